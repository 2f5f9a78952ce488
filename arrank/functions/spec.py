"""What is ranked and how: attributes as scaled integers, so that every score is exact."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class DomainViolation(ValueError):
    """A value lies outside its attribute's declared domain."""


class ScoreOverflow(ValueError):
    """Scores of this domain could exceed 62 bits."""


@dataclass(frozen=True)
class Attribute:
    """A numeric expression, turned into round(value * scale). ``prefer`` says whether high or low values rank first."""

    column: str
    scale: int = 1
    prefer: str = "high"
    lo: int | None = None
    hi: int | None = None

    def expression(self) -> Column:
        c = F.expr(self.column)
        v = F.when(F.isnan(c.cast("double")), None).otherwise(c)
        v = F.round(v * self.scale).cast("bigint") if self.scale != 1 else v.cast("bigint")
        return -v if self.prefer == "low" else v

    @property
    def range(self) -> int:
        return max(1, self.hi - self.lo)


@dataclass(frozen=True)
class RankSpec:
    """Tuple id and two or more attributes. Dual coordinates are distances from the domain's upper ends, so never negative."""

    tuple_id: str
    attributes: tuple[Attribute, ...]

    @property
    def names(self) -> list[str]:
        return [f"x{i + 1}" for i in range(len(self.attributes))]

    def points(self, df: DataFrame) -> DataFrame:
        """tuple_id, x1, x2, .. as integers. Rows with a null or NaN in a ranked attribute are left out (see rejected)."""
        out = df.select(F.expr(self.tuple_id).cast("bigint").alias("tuple_id"), *(a.expression().alias(n) for a, n in zip(self.attributes, self.names)))
        return out.dropna()

    def rejected(self, df: DataFrame) -> DataFrame:
        """n_rejected: rows that points leaves out."""
        bad = F.expr(self.tuple_id).isNull()
        for a in self.attributes:
            bad = bad | a.expression().isNull()
        return df.select(F.count_if(bad).alias("n_rejected"))

    def resolve(self, df: DataFrame) -> "RankSpec":
        """The spec with lo and hi measured where they are not declared; declared ones are checked. One aggregation over the ranked columns."""
        points = self.points(df)
        row = points.agg(*(f(n).alias(f"{n}_{f.__name__}") for n in self.names for f in (F.min, F.max))).first()
        attributes = []
        for a, n in zip(self.attributes, self.names):
            lo, hi = row[f"{n}_min"], row[f"{n}_max"]
            lo, hi = (0, 1) if lo is None else (lo, hi)
            if a.lo is not None and (lo < a.lo or hi > a.hi) and row[f"{n}_min"] is not None:
                raise DomainViolation(f"{a.column}: {lo}..{hi} is not within {a.lo}..{a.hi}")
            attributes.append(a if a.lo is not None else replace(a, lo=lo, hi=hi))
        return replace(self, attributes=tuple(attributes))

    def violations(self, df: DataFrame) -> DataFrame:
        """Points outside the declared domain, to be set aside instead of failing the job."""
        bad = F.lit(False)
        for a, n in zip(self.attributes, self.names):
            bad = bad | ~F.col(n).between(a.lo, a.hi)
        return self.points(df).where(bad)

    def raw_weights(self, weights: tuple[int, ...]) -> tuple[int, ...]:
        """Weights on the normalised scale as integers on the raw one: each times the other attribute's range.

        With more than two attributes the product would overflow; each weight is then times 2**40 over its own range, rounded down.
        """
        if len(weights) > 2:
            return tuple(w * ((1 << 40) // a.range) for w, a in zip(weights, self.attributes))
        out = []
        for i, w in enumerate(weights):
            for j, a in enumerate(self.attributes):
                w *= a.range if j != i else 1
            out.append(w)
        return tuple(out)

    def check(self, weights: tuple[int, ...]) -> None:
        """Raises ScoreOverflow where a score under these raw weights could leave 62 bits."""
        if sum(abs(w) * max(abs(a.lo), abs(a.hi)) for w, a in zip(weights, self.attributes)) >= 1 << 62:
            raise ScoreOverflow(f"weights {weights}")


def score(weights: list[Column | int], names: list[str]) -> Column:
    """Exact linear score of integer attributes."""
    out = F.lit(0).cast("bigint")
    for w, n in zip(weights, names):
        out = out + (w if isinstance(w, Column) else F.lit(w).cast("bigint")) * F.col(n)
    return out
