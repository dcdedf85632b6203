"""Which columns of a DataFrame are what, and boxes: the regions that tree nodes stand for."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pdftree.functions.pdfs import PDF, pdf_faults

INF = float("inf")


@dataclass(frozen=True)
class UncertainSchema:
    """Names of the id, label and weight columns and of the uncertain attributes; attribute numbers follow this order."""

    numeric: tuple[str, ...]
    categorical: tuple[str, ...] = ()
    id: str = "tid"
    label: str = "label"
    weight: str = "w"

    @property
    def attributes(self) -> tuple[str, ...]:
        return self.numeric + self.categorical

    def check(self, df: DataFrame) -> None:
        """Raise unless df has the columns with the right types."""
        kinds = dict(df.dtypes)
        for c in self.numeric:
            if kinds.get(c) != PDF:
                raise TypeError(f"{c} is {kinds.get(c)}, not a distribution")
        for c in self.categorical:
            if kinds.get(c) != "map<string,double>":
                raise TypeError(f"{c} is {kinds.get(c)}, not a map of shares")

    def check_pdfs(self, df: DataFrame) -> DataFrame:
        """(id, attribute, fault) of every rule that a distribution breaks."""
        named = lambda c: F.transform(pdf_faults(c), lambda f: F.struct(F.lit(c).alias("attribute"), f.alias("fault")))
        faults = [named(c) for c in self.numeric]
        for c in self.categorical:
            total = F.aggregate(F.map_values(c), F.lit(0.0), lambda a, x: a + x)
            faults.append(F.when(F.abs(total - 1) > 1e-6, F.array(F.struct(F.lit(c).alias("attribute"), F.lit("total").alias("fault")))).otherwise(F.array().cast("array<struct<attribute:string,fault:string>>")))
        none = F.array().cast("array<struct<attribute:string,fault:string>>")
        return df.select(self.id, F.explode(F.concat(*[F.coalesce(f, none) for f in faults])).alias("f")).select(self.id, "f.attribute", "f.fault")


@dataclass(frozen=True)
class Box:
    """The part of attribute space that reaches a node: lo < x <= hi per numeric attribute, fixed values of categorical ones.

    missing is the share of a tuple without that attribute that goes this way.
    """

    node: int
    bounds: dict[int, tuple[float, float]] = field(default_factory=dict)
    cats: dict[int, str] = field(default_factory=dict)
    missing: dict[int, float] = field(default_factory=dict)

    def cut(self, node: int, attr: int, lo: float, hi: float, share: float) -> Box:
        a, b = self.bounds.get(attr, (-INF, INF))
        return replace(self, node=node, bounds=self.bounds | {attr: (max(a, lo), min(b, hi))}, missing=self.missing | {attr: self.missing.get(attr, 1.0) * share})

    def pick(self, node: int, attr: int, value: str, share: float) -> Box:
        return replace(self, node=node, cats=self.cats | {attr: value}, missing=self.missing | {attr: self.missing.get(attr, 1.0) * share})
