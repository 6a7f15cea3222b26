"""The whole procedure: automatic, interactive, and over many scenarios."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Scenario, local_frame, settled
from ..operators import combine, cost, lam as lam_, topk as topk_
from ..operators.similarity import correspondences, similarity_table
from ..operators.topk import iter_flips
from ..sources import ingest


@dataclass
class Result:
    correspondences: DataFrame
    costs: DataFrame
    assignments: DataFrame
    bits: DataFrame
    lam: DataFrame
    decisions: DataFrame
    classes: DataFrame
    attributes: DataFrame
    edges: DataFrame


def integrate(scn: Scenario, k: int = 10, alpha: float | None = 1.0, how: str = "min", theta: tuple[float, float] = (1.0, 1.0), lam: str | float = "tuned", k_prime: int = 100, min_freq: float = 0.5, constraints: DataFrame | None = None, levels: int | None = None, min_und: float = 0.0, rules: str = "merge_has", corr: DataFrame | None = None) -> Result:
    """The k best integrated graphs of every scenario in scn, ranked. lam: tuned, stable, or a number in 0..1."""
    corr = settled(correspondences(similarity_table(scn, alpha, levels), min_und, how) if corr is None else corr)
    costs = cost.bit_costs(corr, *theta)
    if constraints is not None:
        costs = cost.constrain(costs, constraints)
    rows = settled(topk_.topk(costs, k))
    bits = settled(topk_.to_bits(rows, costs))
    if lam == "tuned":
        chosen = lam_.tune_lambda(corr, bits)
    elif lam == "stable":
        wide = topk_.to_bits(topk_.topk(costs, k_prime), costs)
        chosen = lam_.tune_lambda_stable(corr, wide, min_freq)
    else:
        chosen = corr.select("scenario_id").distinct().withColumn("lambda_units", F.lit(round(float(lam) * 1_000_000_000)).cast("long"))
    decisions = settled(combine.decide(corr, bits, chosen, rules))
    classes = settled(combine.components(scn.concepts, decisions))
    return Result(corr, costs, topk_.with_costs(rows, costs), bits, chosen, decisions, classes, combine.integrated_attributes(scn, decisions, classes), combine.integrated_edges(scn, decisions, classes))


def rendered(r: Result, scenario: str, rank: int) -> tuple[str, str]:
    """DDL and nested types of one integrated schema. Equal names of a class get their source's name in front."""
    here = (F.col("scenario_id") == scenario) & (F.col("rank") == rank)
    plain = lambda x: x.replace(".", "_")
    concepts = sorted(plain(x.class_id) for x in r.classes.where(here).select("class_id").distinct().collect())
    rows = sorted((plain(x.class_id), x.name, x.provenance) for x in r.attributes.where(here).collect())
    twice = {k for k in [(c, n) for c, n, _ in rows] if [(c, n) for c, n, _ in rows].count(k) > 1}
    attributes = [(c, plain(p[0]) if (c, n) in twice else n, "string") for c, n, p in rows]
    edges = sorted((plain(x.src), plain(x.dst), x.label) for x in r.edges.where(here).collect())
    nested = ingest.to_nested(concepts, attributes, edges)
    return ingest.to_relational(concepts, attributes, edges), "\n".join(f"{c}: {t.simpleString()}" for c, t in nested.items())


@dataclass
class Session:
    """One scenario, one ranked vector at a time, with constraints. The bits (metadata) come to the driver once."""

    costs: DataFrame
    most: int = 1_000_000
    scn: Scenario | None = None
    corr: DataFrame | None = None
    fixed: dict[int, bool] = field(default_factory=dict)
    explored: int = 0

    def __post_init__(self) -> None:
        self.rows = [(r.bit, r.c0, r.c1) for r in self.costs.select("bit", "c0", "c1").limit(self.most + 1).collect()]
        if len(self.rows) > self.most:
            raise ValueError(f"more than {self.most} bits for one session")
        self._restart()

    @classmethod
    def over(cls, scn: Scenario, alpha: float | None = 1.0, how: str = "min", levels: int | None = None) -> Session:
        """A session that can give whole schemas (next_schema)."""
        corr = settled(correspondences(similarity_table(scn, alpha, levels), 0.0, how))
        return cls(cost.bit_costs(corr), scn=scn, corr=corr)

    def next_schema(self) -> tuple[int, str]:
        """Cost and the tables of the next integrated schema, a line each: name(columns) -> references."""
        if self.scn is None or self.corr is None:
            raise ValueError("schemas need a session over a scenario")
        total, vector = self.next()
        spark, (name,) = self.scn.spark, {r[0] for r in self.corr.select("scenario_id").distinct().collect()}
        bits = local_frame(spark, [(name, 1, b, on) for b, on in sorted(vector.items())], "scenario_id string, rank int, bit int, used boolean")
        decisions = settled(combine.decide(self.corr, bits, lam_.tune_lambda(self.corr, bits)))
        classes = settled(combine.components(self.scn.concepts, decisions))
        tables = combine.schema_tables(classes, combine.integrated_attributes(self.scn, decisions, classes), combine.integrated_edges(self.scn, decisions, classes))
        return total, "\n".join(f"{r.class_id}({', '.join(r.columns)}) -> {', '.join(r.references)}" for r in tables.orderBy("class_id").collect())

    def _restart(self) -> None:
        self._stream: Iterator = self._vectors()

    def _vectors(self) -> Iterator[tuple[int, dict[int, bool]]]:
        free = sorted((abs(c1 - c0), b) for b, c0, c1 in self.rows if b not in self.fixed)
        start = {b: self.fixed.get(b, c1 <= c0) for b, c0, c1 in self.rows}
        base = sum(c1 if start[b] else c0 for b, c0, c1 in self.rows)
        for total, flips in iter_flips([d for d, _ in free]):
            v = dict(start)
            for p in flips:
                v[free[p][1]] = not v[free[p][1]]
            yield base + total, v

    def next(self) -> tuple[int, dict[int, bool]]:
        """Cost (units, undivided) and bits of the next vector; StopIteration when the space is exhausted."""
        out = next(self._stream)
        self.explored += 1
        return out

    def _fix(self, bit: int, verdict: bool) -> None:
        if self.fixed.get(bit, verdict) != verdict:
            raise ValueError(f"bit {bit} is both required and forbidden")
        self.fixed[bit] = verdict
        self._restart()

    def always(self, bit: int) -> None:
        self._fix(bit, True)

    def never(self, bit: int) -> None:
        self._fix(bit, False)

    def accept(self) -> tuple[int, int]:
        """Constraints added and vectors explored."""
        return len(self.fixed), self.explored
