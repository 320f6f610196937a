"""Description of a cube: which columns are its dimensions, how wide their codes
are, and what happens to nulls, NaN and duplicates."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import types as T

#: Bits of a code by Spark type, where the caller gives no width.
WIDTHS = {T.BooleanType: 1, T.ByteType: 8, T.ShortType: 16, T.IntegerType: 32, T.DateType: 32, T.FloatType: 32}


@dataclass(frozen=True)
class CubeSpec:
    """``w`` is the width of every layer stack: dimensions of fewer bits are
    aligned ``low`` (as plain numbers, splitting only in deep layers) or ``high``
    (splitting from the top)."""

    dims: tuple[str, ...]
    widths: tuple[int, ...]
    align: str = "low"
    null_policy: str = "drop"
    duplicates: str = "drop"
    kinds: tuple[str, ...] = field(default=())

    @property
    def k(self) -> int:
        return len(self.dims)

    @property
    def w(self) -> int:
        return max(self.widths)

    @property
    def codes(self) -> list[str]:
        return [f"d{i}" for i in range(self.k)]

    @classmethod
    def infer(cls, df: DataFrame, dims, widths=None, **options) -> "CubeSpec":
        """Dimensions ``dims`` of ``df``; widths from the schema unless given."""
        types = {f.name: f.dataType for f in df.schema.fields}
        own = tuple(widths) if widths else tuple(WIDTHS.get(type(types[d]), 64) for d in dims)
        if len(own) != len(dims) or not all(1 <= x <= 64 for x in own):
            raise ValueError("one width of 1 to 64 bits for each dimension")
        return cls(tuple(dims), own, kinds=tuple(types[d].simpleString() for d in dims), **options)

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @classmethod
    def from_json(cls, text: str) -> "CubeSpec":
        raw = json.loads(text)
        return cls(**{k: tuple(v) if isinstance(v, list) else v for k, v in raw.items()})
