"""Plans: what each column of a table is to the compressor."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field


@dataclass
class ColumnPlan:
    """``kind``: binary, category, head (frequent values only), number, constant, or fallback (not modelled).

    ``values`` are the dictionary in code order (strings, None for null); ``lo``, ``hi`` the range of
    a number on its lattice; ``nodes`` the number of codes the model sees.
    """

    name: str
    kind: str
    spark_type: str
    values: list = field(default_factory=list)
    lattice: str = "int"
    digits: int = 0
    lo: int = 0
    hi: int = 0
    step: int = 1
    err: float = 0.0
    buckets: int = 0
    width: int = 0  # lattice steps in a bucket of an integral column; 0: buckets cut [flo, fhi] of a float
    flo: float = 0.0
    fhi: float = 0.0
    nullable: bool = False

    @property
    def modelled(self) -> bool:
        return self.kind in ("binary", "category", "head", "number")

    @property
    def nodes(self) -> int:
        """Codes 0 .. nodes-1; for a head the last one means: some other value."""
        if self.kind == "number":
            return self.buckets or (self.hi - self.lo) // self.step + 1
        return len(self.values) + (self.kind == "head")

    @property
    def categorical(self) -> bool:
        return self.kind in ("category", "head")


@dataclass
class TablePlan:
    columns: list[ColumnPlan]
    keep_order: bool = True

    def __getitem__(self, name: str) -> ColumnPlan:
        return next(c for c in self.columns if c.name == name)

    @property
    def modelled(self) -> list[ColumnPlan]:
        return [c for c in self.columns if c.modelled]

    @property
    def fallback(self) -> list[str]:
        return [c.name for c in self.columns if c.kind == "fallback"]

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @staticmethod
    def from_json(text: str) -> TablePlan:
        d = json.loads(text)
        return TablePlan([ColumnPlan(**c) for c in d["columns"]], d["keep_order"])
