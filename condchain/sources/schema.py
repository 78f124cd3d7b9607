"""What a table's columns are to the synthesizer."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class ColumnSpec:
    name: str
    kind: str  # "discrete" or "continuous"
    type: str = "string"  # the Spark type that output is cast to

    @property
    def discrete(self) -> bool:
        return self.kind == "discrete"


@dataclass(frozen=True)
class TableSpec:
    """Columns in chain order; the target is a discrete column, by default the last."""

    columns: tuple[ColumnSpec, ...]
    target: str
    ranges: dict = field(default_factory=dict, hash=False)  # (least, largest) of continuous columns
    classes: dict = field(default_factory=dict, hash=False)  # the number of distinct values

    @property
    def names(self) -> list[str]:
        return [c.name for c in self.columns]

    def __getitem__(self, name: str) -> ColumnSpec:
        return next(c for c in self.columns if c.name == name)

    def to_json(self) -> str:
        return json.dumps({"columns": [asdict(c) for c in self.columns], "target": self.target, "ranges": self.ranges, "classes": self.classes})

    @classmethod
    def from_json(cls, text: str) -> TableSpec:
        d = json.loads(text)
        return cls(tuple(ColumnSpec(**c) for c in d["columns"]), d["target"], {k: tuple(v) for k, v in d["ranges"].items()}, d["classes"])

    @classmethod
    def infer(cls, df: DataFrame, target: str, columns: list[str] | None = None, most_integer: int = 32, most_float: int = 16, **kinds: str) -> TableSpec:
        """One aggregate over the table. Text, booleans and numbers of few distinct values are discrete; ``kinds`` overrides."""
        names = columns or [c for c in df.columns if c != target] + [target]
        numeric = {f.name: f.dataType for f in df.schema if isinstance(f.dataType, T.NumericType)}
        stats = df.agg(
            *(F.approx_count_distinct(n).alias(f"n_{n}") for n in names),
            *(f(F.col(n).cast("double")).alias(f"{k}_{n}") for n in names if n in numeric for k, f in (("lo", F.min), ("hi", F.max))),
        ).first()
        found, ranges, classes = [], {}, {}
        for n in names:
            kind = df.schema[n].dataType
            few = stats[f"n_{n}"] <= (most_float if isinstance(kind, (T.DoubleType, T.FloatType, T.DecimalType)) else most_integer)
            what = kinds.get(n) or ("discrete" if n == target or n not in numeric or few else "continuous")
            found.append(ColumnSpec(n, what, kind.simpleString()))
            classes[n] = stats[f"n_{n}"]
            if what == "continuous":
                ranges[n] = (stats[f"lo_{n}"], stats[f"hi_{n}"])
        return cls(tuple(found), target, ranges, classes)
