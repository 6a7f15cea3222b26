"""What the ranked method is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import UNIT, Scenario
from .cost import bit_costs
from .similarity import undirected
from .topk import topk_exhaustive, topk_fold


def threshold_pipeline(corr: DataFrame, tau: float = 0.5, how: str = "avg") -> DataFrame:
    """Both directions become one weight, pairs at or over tau stay, weights and directions are forgotten."""
    return corr.where(undirected(F.col("s_lr"), F.col("s_rl"), how) >= F.lit(int(tau * UNIT))).select("scenario_id", "bit", "left_id", "right_id")


def unranked(costs: DataFrame, k: int) -> DataFrame:
    """All vectors in the order of their masks over bits (no ranking): the first k."""
    flat = costs.select("scenario_id", "bit", F.pow(F.lit(2), F.col("bit")).cast("long").alias("c1"), F.lit(0).cast("long").alias("c0"), *[c for c in ("fixed", "verdict") if c in costs.columns])
    return topk_exhaustive(flat, k)


def template_integrate(scn: Scenario, template: DataFrame) -> DataFrame:
    """An expert's template (scenario_id, schema_id, concept_id, target): attributes accumulate at the targets."""
    placed = scn.attributes.join(template, ["scenario_id", "schema_id", "concept_id"], "left").withColumn("target", F.coalesce("target", "concept_id"))
    return placed.groupBy("scenario_id", "target").agg(F.count_distinct("attr_id").alias("n_attr"), F.count_distinct("schema_id", "concept_id").alias("n_sources"), F.array_sort(F.collect_set("attr_id")).alias("attributes"))


def cheapest_matching(delta: dict[tuple[int, int], int], lefts: int, rights: int) -> list[int]:
    """For each left its right, or -1, so that the sum of delta over chosen pairs is least (a left may stay alone at 0).

    Shortest augmenting paths with potentials, over the rights and one idle partner for each left; whole numbers of any size.
    """
    inf = 1 + 2 * sum(abs(x) for x in delta.values())
    wide = rights + lefts
    cost = [[delta.get((i, j), inf) if j < rights else (0 if j - rights == i else inf) for j in range(wide)] for i in range(lefts)]
    u, v, owner = [0] * lefts, [0] * wide, [-1] * wide
    for i in range(lefts):
        reach: list[int | None] = [None] * wide
        came, done, row, free = [-1] * wide, [False] * wide, i, -1
        at = -1
        while free < 0:
            best = None
            for j in range(wide):
                if not done[j]:
                    step = cost[row][j] - u[row] - v[j]
                    if reach[j] is None or step < reach[j]:
                        reach[j], came[j] = step, at
                    if best is None or reach[j] < reach[best]:
                        best = j
            gain = reach[best]
            u[i] += gain
            for j in range(wide):
                if done[j]:
                    u[owner[j]] += gain
                    v[j] -= gain
                elif reach[j] is not None:
                    reach[j] -= gain
            done[best], at = True, best
            if owner[best] < 0:
                free = best
            else:
                row = owner[best]
        while free >= 0:
            before = came[free]
            owner[free] = owner[before] if before >= 0 else i
            free = before
    out = [-1] * lefts
    for j in range(rights):
        if owner[j] >= 0 and cost[owner[j]][j] < inf:
            out[owner[j]] = j
    return out


def matchings_in_order(pairs: list[tuple[int, object, object, int]], k: int) -> list[tuple[int, list[int]]]:
    """The k cheapest sets of pairs (bit, left, right, delta) without a common side, as (sum, bits), ordered by (sum, mask).

    The best set is a cheapest matching; the sets that are left are split by the first pair in which they differ from
    it, and each part's best is a matching again. The mask breaks ties as lower digits of the weights do.
    """
    import heapq

    lefts, rights = (sorted({p[s] for p in pairs}) for s in (1, 2))
    li, ri = ({x: i for i, x in enumerate(s)} for s in (lefts, rights))
    scale = 1 << (max((p[0] for p in pairs), default=0) + 1)
    weight = {p[0]: p[3] * scale + (1 << p[0]) for p in pairs}
    by_bit = {p[0]: p for p in pairs}

    def best(must: frozenset, never: frozenset):
        taken = {by_bit[b][1] for b in must}, {by_bit[b][2] for b in must}
        edges, names = {}, {}
        for bit, a, b, _ in pairs:
            if bit not in must and bit not in never and a not in taken[0] and b not in taken[1]:
                at = li[a], ri[b]
                if at not in edges or weight[bit] < edges[at]:
                    edges[at], names[at] = weight[bit], bit
        found = cheapest_matching(edges, len(lefts), len(rights))
        bits = must | {names[i, j] for i, j in enumerate(found) if j >= 0}
        return sum(weight[b] for b in bits), sorted(bits), must, never

    out, queue, tie = [], [], 0
    if k > 0:
        heapq.heappush(queue, (*best(frozenset(), frozenset())[:2], tie, frozenset(), frozenset()))
    while queue and len(out) < k:
        _, bits, _, must, never = heapq.heappop(queue)
        out.append((sum(by_bit[b][3] for b in bits), bits))
        # other sets of this part: those without its first own bit; with it and without the second; ...; with all and one more
        free = [b for b in bits if b not in must]
        kept = set(must)
        for b in free:
            total, found, m, x = best(frozenset(kept), never | {b})
            tie += 1
            heapq.heappush(queue, (total, found, tie, m, x))
            kept.add(b)
        used = {by_bit[b][1] for b in bits}, {by_bit[b][2] for b in bits}
        more = [p[0] for p in pairs if p[0] not in bits and p[0] not in never and p[1] not in used[0] and p[2] not in used[1]]
        banned = set(never)
        for b in more:
            total, found, m, x = best(frozenset(kept) | {b}, frozenset(banned))
            tie += 1
            heapq.heappush(queue, (total, found, tie, m, x))
            banned.add(b)
    return out


def topk_one_to_one(corr: DataFrame, k: int) -> DataFrame:
    """The k cheapest vectors in which no concept takes part in two pairs, by matchings: polynomial in bits and k.

    scenario_id, rank, bits (used bits), cost_units. Ties are ordered by mask. A scenario's bits are solved in one task.
    """
    import pandas as pd

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        base = int(pdf["c0"].sum())
        rows = matchings_in_order([(int(b), l, r, int(c1) - int(c0)) for b, l, r, c0, c1 in zip(pdf["bit"], pdf["left_id"], pdf["right_id"], pdf["c0"], pdf["c1"], strict=True)], k)
        return pd.DataFrame([(pdf["scenario_id"].iloc[0], i, bits, base + total) for i, (total, bits) in enumerate(rows, 1)], columns=["scenario_id", "rank", "bits", "cost_units"])

    return bit_costs(corr).groupBy("scenario_id").applyInPandas(run, "scenario_id string, rank int, bits array<int>, cost_units long")


def topk_one_to_many(corr: DataFrame, k: int) -> DataFrame:
    """The k cheapest vectors in which each right concept has one left partner at most, folded concept by concept.

    scenario_id, rank, bits (used bits), cost_units. Ties are ordered by the list of used bits.
    """
    costs = bit_costs(corr)
    choice = costs.select("scenario_id", "right_id", F.struct((F.col("c1") - F.col("c0")).alias("delta"), F.array("bit").alias("bits")).alias("c"))
    none = "array(named_struct('delta', 0L, 'bits', cast(array() as array<int>)))"
    per = choice.groupBy("scenario_id", "right_id").agg(F.array_sort(F.concat(F.expr(none), F.collect_list("c"))).alias("choices"))
    whole = per.groupBy("scenario_id").agg(F.array_sort(F.collect_list(F.struct("right_id", "choices"))).alias("x"))
    base = costs.groupBy("scenario_id").agg(F.sum("c0").alias("base"))
    step = "flatten(transform(acc, a -> transform(y.choices, c -> named_struct('delta', a.delta + c.delta, 'bits', array_sort(concat(a.bits, c.bits))))))"
    fold = F.expr(f"aggregate(x, {none}, (acc, y) -> slice(array_sort({step}), 1, {int(k)}))")
    out = whole.join(base, "scenario_id").select("scenario_id", "base", F.posexplode(fold).alias("rank", "f"))
    return out.select("scenario_id", (F.col("rank") + 1).cast("int").alias("rank"), F.col("f.bits").alias("bits"), (F.col("base") + F.col("f.delta")).alias("cost_units"))


def ablation(corr: DataFrame, how: str, k: int) -> DataFrame:
    """The ranking under another undirected similarity."""
    return topk_fold(bit_costs(corr.withColumn("s_und", undirected(F.col("s_lr"), F.col("s_rl"), how))), k)
