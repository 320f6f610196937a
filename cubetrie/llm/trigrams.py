"""Boolean trigram queries derived from regular expressions.

A query is a disjunction of conjunctions: a list of sets of trigrams, of which
one set at least must stand wholly in any text that the expression matches.
``None`` says that the expression has no mandatory trigram. Trigrams are in lower
case and are looked up in the lower-cased text, which can only widen the set of
candidates."""

from __future__ import annotations

import re._constants as rc
import re._parser as rp

#: Beyond these sizes an exact set is given up and a query is widened; never the
#: other way round, so no match is lost.
MAX_STRINGS, MAX_CONJUNCTIONS, MAX_CLASS = 64, 64, 8


def _strings(items) -> list[tuple[str, object]]:
    """A sequence as parts: ("lit", set of strings) or ("gap", query or None)."""
    parts = []
    for op, arg in items:
        if op is rc.LITERAL:
            parts.append(("lit", {chr(arg).lower()}))
        elif op is rc.IN and len(arg) <= MAX_CLASS and all(a is rc.LITERAL for a, _ in arg):
            parts.append(("lit", {chr(c).lower() for _, c in arg}))
        elif op is rc.SUBPATTERN:
            inner = _strings(arg[-1])
            parts += inner
        elif op is rc.BRANCH:
            branches = [_strings(b) for b in arg[1]]
            flat = [_flatten(b) for b in branches]
            if all(f is not None for f in flat) and sum(map(len, flat)) <= MAX_STRINGS:
                parts.append(("lit", set().union(*flat)))
            else:
                parts.append(("gap", _any([_query(b) for b in branches])))
        elif op in (rc.MAX_REPEAT, rc.MIN_REPEAT, rc.POSSESSIVE_REPEAT):
            low, high, inner = arg
            inner_parts = _strings(inner)
            flat = _flatten(inner_parts)
            if (low, high) == (0, 1) and flat is not None:
                parts.append(("lit", flat | {""}))
            elif low == high and low <= 8 and flat is not None and len(flat) ** low <= MAX_STRINGS:
                parts += inner_parts * low
            else:
                parts.append(("gap", _query(inner_parts) if low else None))
        elif op is rc.AT:
            continue
        else:
            parts.append(("gap", None))
    return parts


def _flatten(parts) -> set[str] | None:
    out = {""}
    for kind, x in parts:
        if kind != "lit" or len(out) * len(x) > MAX_STRINGS:
            return None
        out = {a + b for a in out for b in x}
    return out


def _all(queries):
    """Conjunction of queries in disjunctive form."""
    out = None
    for q in queries:
        if q is None:
            continue
        if out is None:
            out = q
        elif len(out) * len(q) <= MAX_CONJUNCTIONS:
            out = [a | b for a in out for b in q]
    return out


def _any(queries):
    return None if any(q is None for q in queries) else [s for q in queries for s in q]


def _of_strings(strings):
    grams = [frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings]
    return None if any(not g for g in grams) else list(dict.fromkeys(grams))


def _query(parts):
    found, run = [], {""}
    for kind, x in [*parts, ("gap", None)]:
        if kind == "lit" and len(run) * len(x) <= MAX_STRINGS:
            run = {a + b for a in run for b in x}
            continue
        found.append(_of_strings(run))
        run = set(x) if kind == "lit" else {""}
        if kind == "gap":
            found.append(x)
    return _all(found)


def trigram_query(pattern: str) -> list[frozenset[str]] | None:
    """The query of ``pattern`` (Python and Java syntax alike), supersets of
    another conjunction left out; None: no mandatory trigram, scan fully."""
    q = _query(_strings(rp.parse(pattern)))
    return None if q is None else [s for s in dict.fromkeys(q) if not any(o < s for o in q)]
