"""Distances between a query and an image of its shape: sums of label costs over edges and vertices.

Each is a Spark expression over the values of one position, and the same rule in Python for bounded search."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column
from pyspark.sql import functions as F

Scores = tuple[tuple[str, str, float], ...]


def score_table(scores: dict[tuple[str, str], float]) -> Scores:
    """Both directions of a table of label costs."""
    full = {(b, a): s for (a, b), s in scores.items()} | scores
    return tuple(sorted((a, b, float(s)) for (a, b), s in full.items()))


@dataclass(frozen=True)
class Distance:
    """kind: mutation (cost of changing a label, 1 unless a score says otherwise) or linear (difference of weights).

    numeric says which columns carry the values: labels or weights."""

    kind: str = "mutation"
    use_e: bool = True
    use_v: bool = False
    score_e: Scores | None = None
    score_v: Scores | None = None
    scale: float = 1.0

    def __post_init__(self):
        if self.kind not in ("mutation", "linear"):
            raise ValueError("kind is mutation or linear")
        if not (self.use_e or self.use_v):
            raise ValueError("a distance needs edges or vertices")
        if self.scale < 0 or any(s < 0 for t in (self.score_e, self.score_v) if t for *_, s in t):
            raise ValueError("costs may not be negative: the sum over fragments would not bound the distance")

    @property
    def numeric(self) -> bool:
        return self.kind == "linear"

    @property
    def e_col(self) -> str:
        return "eweight" if self.numeric else "elabel"

    @property
    def v_col(self) -> str:
        return "vweight" if self.numeric else "vlabel"

    def cost(self, a: Column, b: Column, vertex: bool = False) -> Column:
        """Cost of one position. A missing value differs from all but a missing one (weights: by the value itself)."""
        if self.numeric:
            zero = F.lit(0.0)
            return F.abs(F.coalesce(a, zero) - F.coalesce(b, zero)) * F.lit(self.scale)
        unit = F.when(a.eqNullSafe(b), F.lit(0.0)).otherwise(F.lit(1.0))
        scores = self.score_v if vertex else self.score_e
        if scores:
            table = F.create_map(*[F.lit(x) for p, q, s in scores for x in (f"{p}\x1f{q}", s)])
            unit = F.when(a.eqNullSafe(b), F.coalesce(F.try_element_at(table, F.concat_ws("\x1f", a, b)), F.lit(0.0))).otherwise(F.coalesce(F.try_element_at(table, F.concat_ws("\x1f", a, b)), F.lit(1.0)))
        return unit * F.lit(self.scale) if self.scale != 1.0 else unit

    def value(self, a, b, vertex: bool = False) -> float:
        """The same in Python."""
        if self.numeric:
            return abs((a or 0.0) - (b or 0.0)) * self.scale
        scores = self.score_v if vertex else self.score_e
        found = {(p, q): s for p, q, s in scores}.get((a, b)) if scores else None
        return (found if found is not None else 0.0 if a == b else 1.0) * self.scale

    def between(self, vec: Column, query: Column, n_e: int) -> Column:
        """Of two aligned vectors (edges first, n_e of them, then vertices), unrolled over their positions."""
        raise_n = n_e if self.use_e else 0
        return F.aggregate(F.zip_with(vec, query, lambda a, b: F.struct(a.alias("a"), b.alias("b"))), F.struct(F.lit(0).alias("k"), F.lit(0.0).alias("s")), lambda s, x: F.struct((s["k"] + 1).alias("k"), (s["s"] + (F.when(s["k"] < raise_n, self.cost(x["a"], x["b"])).otherwise(self.cost(x["a"], x["b"], True)) if self.use_v else self.cost(x["a"], x["b"]))).alias("s")), lambda s: s["s"])


def mutation(use_e: bool = True, use_v: bool = False, score_e: dict | None = None, score_v: dict | None = None, edge_only: bool = False) -> Distance:
    return Distance("mutation", use_e, use_v and not edge_only, score_table(score_e) if score_e else None, score_table(score_v) if score_v else None)


def linear(use_v: bool = False, use_e: bool = True, scale: float = 1.0) -> Distance:
    return Distance("linear", use_e, use_v, scale=scale)


@dataclass(frozen=True)
class Mixed:
    """A categorical distance plus alpha times a numeric one; both parts bound from below, so their sum does."""

    md: Distance
    ld: Distance
    alpha: float = 1.0

    def __post_init__(self):
        if self.alpha < 0:
            raise ValueError("alpha may not be negative")


def mixed(alpha: float, md: Distance | None = None, ld: Distance | None = None) -> Mixed:
    return Mixed(md or mutation(), ld or linear(), alpha)


def validate(scores: dict[tuple[str, str], float]) -> dict[str, bool]:
    """What a table of label costs allows: any index needs non-negative costs, a metric index a metric."""
    labels = sorted({x for pair in scores for x in pair})
    cost = lambda a, b: scores.get((a, b), scores.get((b, a), 0.0 if a == b else 1.0))
    pairs, triples = list(product(labels, repeat=2)), list(product(labels, repeat=3))
    return {
        "non_negative": all(s >= 0 for s in scores.values()),
        "symmetric": all(scores.get((a, b), s) == scores.get((b, a), s) for (a, b), s in scores.items()),
        "zero_on_equal": all(cost(a, a) == 0 for a in labels),
        "zero_only_on_equal": all(cost(a, b) > 0 for a, b in pairs if a != b),
        "triangle": all(cost(a, c) <= cost(a, b) + cost(b, c) for a, b, c in triples),
    }


def is_metric(d: Distance) -> bool:
    return all(v for t in (d.score_e, d.score_v) if t for v in validate({(a, b): s for a, b, s in t}).values())
