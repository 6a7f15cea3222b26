"""Worked examples, brute force and invariants of the ranked integration."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from rankmerge import scenarios as sc
from rankmerge.model import CORRESPONDENCES, local_frame, settled
from rankmerge.operators import baselines, combine, cost, lam, measures, similarity, topk
from rankmerge.plans.integrate import Session, integrate
from rankmerge.sources import ingest


def brute(deltas, k):
    rows = sorted((sum(deltas[p] for p in s), sum(1 << p for p in s)) for n in range(len(deltas) + 1) for s in itertools.combinations(range(len(deltas)), n))
    return rows[:k]


def test_lazy_enumeration_is_exact():
    r = random.Random(1)
    for _ in range(400):
        deltas = sorted(r.choice([0, 1, 2, 5, 7, 11, r.randint(0, 50)]) for _ in range(r.randint(0, 9)))
        got = [(t, sum(1 << p for p in f)) for t, f in itertools.islice(topk.iter_flips(deltas), 600)]
        assert got == brute(deltas, 600)


def test_two_to_the_flips_is_at_most_the_rank():
    for rank, (_, f) in zip(range(1, 300), topk.iter_flips([3, 4, 9, 11, 20, 21, 22, 40, 41, 60]), strict=False):
        assert 2 ** len(f) <= rank


def costs_of(spark, sims):
    return cost.bit_costs(local_frame(spark, [("s", i, f"a{i}", f"b{i}", x, x, x) for i, x in enumerate(sims)], CORRESPONDENCES))


def test_all_enumerators_agree(spark):
    c = costs_of(spark, [int(x * 1e9) for x in (0.5, 0.9, 0.4, 0.6, 0.1, 0.75, 0.5)])
    ways = [sorted((r.rank, r.delta, tuple(r.flips)) for r in f(c, 20).collect()) for f in (topk.topk_fold, topk.topk_lazy, topk.topk_relational, topk.topk_exhaustive)]
    assert ways[0] == ways[1] == ways[2] == ways[3] and len(ways[0]) == 20
    few = costs_of(spark, [10**9])
    assert len(topk.topk_fold(few, 10).collect()) == 2


@pytest.mark.parametrize("x3,first,sums", [(611, 0.319375, [0, 222, 278, 312, 334, 334]), (527, 0.329875, [0, 54, 278, 312, 332, 334])])
def test_running_example(spark, x3, first, sums):
    c = cost.bit_costs(sc.example(spark, x3))
    rows = sorted(topk.with_costs(topk.topk(c, 6), c).collect(), key=lambda r: r.rank)
    assert rows[0].cost == pytest.approx(first)
    assert [r.delta // 10**6 for r in rows] == sums


def test_star_similarities(spark):
    corr = settled(similarity.correspondences(similarity.similarity_table(sc.scenario(spark, "star"), levels=4)))
    got = {(r.left_id, r.right_id): (r.s_lr, r.s_rl) for r in corr.collect()}
    assert len(got) == 32
    units = lambda a, b: round(a * 10**9 / b)
    assert got["part", "item"] == (units(5, 6), 10**9)
    assert got["lineitem", "sale_line"] == (units(98, 165), units(59, 64))
    assert got["orders", "vendor"] == (units(1, 270), units(1, 12))
    costs = cost.bit_costs(corr)
    bits = settled(topk.to_bits(settled(topk.topk(costs, 10)), costs))
    by_k = {r.rank: r.lambda_units for r in lam.lambda_by_k(corr, bits).collect()}
    assert [by_k[k] for k in (1, 3, 5, 10)] == [units(5, 6), units(1, 2), units(1, 3), units(1, 3)]
    assert lam.violations(corr, bits, lam.tune_lambda(corr, bits)).count() == 0
    one = {(r.left_id, r.right_id): r.action for r in combine.decide(corr, bits.where("rank = 1"), local_frame(spark, [("star", units(5, 6))], "scenario_id string, lambda_units long")).collect()}
    assert one == {("customer", "party"): "merge", ("part", "item"): "merge", ("nation", "geo"): "left_has_right", ("supplier", "vendor"): "left_has_right", ("orders", "sale"): "left_has_right", ("lineitem", "sale_line"): "left_has_right"}


def test_cycle_converges(spark):
    for levels, want in ((1, 0.833333), (3, 0.972222), (10, 0.999957)):
        t = similarity.similarity_table(sc.scenario(spark, "cycle"), levels=levels)
        got = {(r.left_id, r.right_id): r.s_lr / 1e9 for r in t.collect()}
        assert got["employee", "worker"] == pytest.approx(want, abs=1e-5)


def test_constraints_halve_the_space(spark):
    c = costs_of(spark, [700_000_000, 400_000_000, 900_000_000])
    fixed = cost.constrain(c, local_frame(spark, [("s", 0, False)], "scenario_id string, bit int, verdict boolean"))
    rows = settled(topk.topk(fixed, 100))
    assert rows.count() == 4
    assert topk.to_bits(rows, fixed).where("bit = 0 and used").count() == 0


def test_session_reaches_its_target(spark):
    s = Session(cost.bit_costs(sc.example(spark)))
    _, best = s.next()
    assert [b for b, v in sorted(best.items()) if v] == [0, 1, 2, 3]
    s.never(3)
    s.always(7)
    total, v = s.next()
    assert v[7] and not v[3] and s.accept() == (2, 2)
    with pytest.raises(ValueError):
        s.never(7)


def test_expert_needs_a_constraint_where_the_ranking_is_late():
    rows = [(b, x, 1000 - x) for b, x in enumerate((900, 800, 20, 700, 100, 950, 960, 970, 980, 990))]
    target = {b: b != 4 for b, _, _ in rows}
    assert measures.simulated_expert(rows, target)[0] == 1  # one bit differs from the best vector
    # flips below the target's 960: none, 400, 600, 800, 800, 900, 920, 940
    assert measures.simulated_expert(rows, target, "scan", most=8) == (0, -1)
    assert measures.simulated_expert(rows, target, "scan", most=10) == (0, 9)


def test_integration_is_complete(spark):
    scn = sc.scenario(spark, "party")
    r = integrate(scn, 6, levels=2)
    assert combine.check_integration(scn, r.decisions, r.classes, r.attributes).count() == 0
    assert {x.rank for x in r.assignments.collect()} == {1, 2, 3, 4, 5, 6}


def test_one_to_one(spark):
    corr = settled(similarity.correspondences(similarity.similarity_table(sc.scenario(spark, "party"), levels=2)))
    ends = {r.bit: (r.left_id, r.right_id) for r in corr.collect()}
    for r in baselines.topk_one_to_one(corr, 5).collect():
        assert all(len({ends[b][i] for b in r.bits}) == len(r.bits) for i in (0, 1))


def test_nested_schema_walk(spark):
    from pyspark.sql.types import StructType

    t = StructType.fromDDL("a int, xs array<struct<b: string, ys: array<struct<c: int>>>>, m map<string, int>")
    g = ingest.graph_from_struct(spark, "n", {"L": ({"top": t}, [])})
    assert {(r.src_id, r.dst_id) for r in g.edges.collect()} == {("xs", "top"), ("ys", "xs"), ("m", "top")}
    assert {r.concept_id: r.n_attr for r in g.concepts.collect()} == {"top": 1, "xs": 1, "ys": 1, "m": 2}


def test_stability_falls(spark):
    c = cost.bit_costs(sc.synthetic(spark, 5))
    curve = {r.k: r.drift for r in lam.stability_curve(topk.to_bits(settled(topk.topk_fold(c, 40)), c), (1, 10, 20, 30, 40)).collect()}
    assert curve[40] < curve[10]


def test_fold_has_no_python_and_similarity_no_product(spark):
    c = costs_of(spark, [1, 2, 3])
    plan = topk.topk_fold(c, 4)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Pandas" not in plan
    plan = similarity.similarity_table(sc.scenario(spark, "split"), levels=1)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_source_distances_take_whole_tables(spark, tmp_path):
    from rankmerge.plans.queries import QUERIES

    r = random.Random(5)
    word = lambda: r.choice("aeiou") * r.randint(1, 3) + r.choice("bcdfg") * r.randint(1, 3)
    rows = [(i, " ".join(word() for _ in range(r.choice([0, 3, 70, 300]))) if i % 9 else None, r.choice(["en", "de", None]), f"s{i % 6}" if i % 11 else None) for i in range(90)]
    rows += [(200, "Same words, same WORDS", "fr", "s0"), (201, "words same", "es", "s5"), (200, "other", "fr", "s0")]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    import re

    sets = [(s, i, set(re.findall("[a-z]+", (t or "").lower()))) for i, t, _, s in rows if s]
    near = {}
    for s, i, a in sets:
        for t, _, b in sets:
            if s != t:
                near[s, i, t] = min(near.get((s, i, t), 1), 1 - len(a & b) / len(a | b) if a | b else 1)
    want = {}
    for (s, _, t), d in near.items():
        want.setdefault((s, t), []).append(d)
    got = {(x.left_set, x.right_set): x.distance for x in QUERIES["hausdorff_source_tokens"](spark, str(tmp_path)).collect()}
    assert got == pytest.approx({k: sum(v) / len(v) for k, v in want.items()}, abs=1e-5) and len(got) == 30
    few = similarity.nearest_sets(spark.createDataFrame([(s, i, sorted(w)) for s, i, w in sets], "left_set string, obj long, words array<string>"), slice_words=500, common=7)
    assert {(x.left_set, x.obj, x.right_set): x.d for x in few.groupBy("left_set", "obj", "right_set").agg(F.min("d").alias("d")).collect()} == pytest.approx(near)


def test_nearest_sets_are_exchanged_once(spark):
    """every object was sent to each slice; now pairs of packs are read again, and nothing is multiplied before an exchange."""
    sets = spark.createDataFrame([(f"s{i % 3}", i, [f"w{i % 7}", f"w{i % 4}", f"x{i % 5}"]) for i in range(60)], "left_set string, obj long, words array<string>")
    out = similarity.nearest_sets(sets, slice_words=20)
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Inner" in plan and "Generate" not in plan
    assert out.count() == 120


def test_likest_packs_counts_by_size():
    """each pair took a column of its own in the product; now counts of several sets share a number, exactly up to each limit."""
    import numpy as np
    import pyarrow as pa

    r = np.random.default_rng(3)
    sizes = [0, 1, 5, 62, 63, 64, 65, 200, 254, 255, 256, 257, 900, 4094, 4095, 4096, 4097]

    def packed(kinds):
        rows = [(f"s{i % 3}", i, r.choice(400 if n < 300 else 5000, n, replace=False).astype(np.int64) * (1 << 40), k) for k in kinds for i, n in enumerate(sizes * 2)]
        rows += [(f"s{(i + 1) % 3}", i, w, k) for _, i, w, k in rows[:17]]  # the same sets in other sources
        b = pa.record_batch({"left_set": pa.array([x[0] for x in rows]), "obj": pa.array([x[1] for x in rows]), "w": pa.array([x[2] for x in rows], pa.list_(pa.int64())), "like": pa.array([x[3] for x in rows], pa.int32())})
        out = list(similarity._packs(10**9)(iter([b])))
        assert len(out) == len(kinds)
        return out[0]

    def read(b):
        x = similarity._Pack(b.column("names")[0].as_py(), b.column("sets")[0].as_py(), 8)
        cut = np.cumsum(x.size)[:-1]
        return x, [(x.names[n], set(x.vocabulary[w].tolist())) for n, w in zip(x.name, np.split(x.words, cut), strict=True)]

    (x, xs), (y, ys) = read(packed([1, 2])), read(packed([4]))
    for a, b in (((x, xs), (y, ys)), ((x, xs), (x, xs))):
        for common in (3000, 5, 0):
            for got, mine, other in zip(similarity._likest(a[0], b[0], common), (a[1], b[1]), (b[1], a[1]), strict=True):
                for i, (own, v) in enumerate(mine):
                    for name in {n for n, _ in other} - {own}:
                        assert got[name][i] == max(len(v & w) / max(1, len(v) + len(w)) for n, w in other if n == name)


def test_nearest_sets_do_not_depend_on_likes(spark):
    r = random.Random(8)
    rows = [(f"s{i % 4}", i, r.sample([f"{'ab'[i % 2]}{k}" for k in range(40)] + ["x", "y"], r.randint(0, 12)), [None, "a", "b"][i % 3]) for i in range(80)]
    sets = spark.createDataFrame(rows, "left_set string, obj long, words array<string>, like string")
    key = lambda t: sorted((x.left_set, x.obj, x.right_set, x.d) for x in t.collect())
    assert key(similarity.nearest_sets(sets, slice_words=60)) == key(similarity.nearest_sets(sets.drop("like")))


def test_profile_covers_every_column(spark, tmp_path):
    from rankmerge.plans.queries import EVERY_TABLE, QUERIES

    want = {}
    for n, t in enumerate(EVERY_TABLE):
        rows = [(i % (n + 2), None if i % 5 == 0 else f"text {i * n % 7}", i / 4, [float(i)]) for i in range(20)]
        spark.createDataFrame(rows, "a_key long, text string, price double, embedding array<double>").write.parquet(f"{tmp_path}/{t}.parquet")
        for c, name in enumerate(("a_key", "text", "price")):
            have = [str(r[c]) for r in rows if r[c] is not None]
            want[f"{t}.{name}"] = (20, 20 - len(have), len(set(have)), *((min(have), max(have)) if name != "price" else (None, None)))
    got = {x[0]: tuple(x[1:]) for x in QUERIES["column_profile"](spark, str(tmp_path)).collect()}
    assert {k: v for k, v in got.items() if not k.endswith(".embedding")} == want
    assert "embeddings.embedding" not in got and "pages.embedding" in got


def test_cycle_goes_on_until_nothing_is_under_way(spark):
    from rankmerge.plans.queries import QUERIES

    got = {(r.left_id, r.right_id): (r.s_lr, r.s_rl) for r in QUERIES["directed_similarity_cycle_converged"](spark, "").collect()}
    for pair, want in {("employee", "worker"): 10**9, ("department", "unit"): 10**9, ("employee", "unit"): 10**9 // 2, ("department", "worker"): 10**9 // 2}.items():
        assert got[pair] == pytest.approx((want, want), abs=1)


def test_walks_of_deep_chains_and_long_cycles(spark):
    from rankmerge.model import declare

    chain = "; ".join(f"c{i}(a)->c{i + 1}" for i in range(12)) + "; c12(a)"
    ring = "; ".join(f"r{i}(a)->r{(i + 1) % 41}" for i in range(41))
    scn = declare(spark, "s", {"L": chain, "R": ring}, "")
    whole = similarity.walk_mass(scn).where("schema_id = 'L'").join(scn.concepts.select("scenario_id", "schema_id", "concept_id", "n_attr"), ["scenario_id", "schema_id", "concept_id"])
    assert {r.root: r.s for r in whole.groupBy("root").agg(F.sum(F.col("share") * F.col("n_attr")).alias("s")).collect()} == pytest.approx({f"c{i}": 1 for i in range(13)}, abs=1e-9)
    assert {r.name for r in ingest.validate(scn).where("issue = 'cycle'").collect()} == {f"r{i}" for i in range(41)}
    with pytest.warns(UserWarning, match="32 levels"):
        similarity.walk_mass(declare(spark, "s", {"L": "x()->y; y()->x", "R": "z(a)"}, ""))
