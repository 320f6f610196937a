"""Operators for preparing training text: one module per operator, thin
contract queries in :mod:`cubetrie.llm.contract`. Nothing outside this
subpackage imports it."""
