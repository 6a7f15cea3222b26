"""Methods beyond the declared pairs: long chains of matches and references, cycles, matchings, sketches, streams, sessions."""

import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from rankmerge import scenarios as sc
from rankmerge.functions import register
from rankmerge.model import declare, local_frame, settled
from rankmerge.operators import baselines, combine, cost, lam, measures, similarity, topk
from rankmerge.plans import integrate, materialize
from rankmerge.sources import ingest, match
from rankmerge.streaming import drift


def decisions_frame(spark, rows):
    return local_frame(spark, [("s", 1, b, l, r, a, "applied") for b, l, r, a in rows], "scenario_id string, rank int, bit int, left_id string, right_id string, action string, status string")


def test_a_chain_of_matches_is_one_attribute(spark):
    scn = declare(spark, "s", {"L": "p(a1,a2,a3,z); q(c)", "R": "x(b1,b2); y(d)"}, "p.a1=x.b1; p.a2=x.b1; p.a2=x.b2; p.a3=x.b2; q.c=y.d")
    dec = decisions_frame(spark, [(0, "p", "x", "merge")])
    cls = settled(combine.components(scn.concepts, dec))
    got = {(x.class_id, x.name): x.provenance for x in combine.integrated_attributes(scn, dec, cls).collect()}
    assert got[("L.p", "a1")] == ["L.p.a1", "L.p.a2", "L.p.a3", "R.x.b1", "R.x.b2"]
    assert set(got) == {("L.p", "a1"), ("L.p", "z"), ("L.q", "c"), ("R.y", "d")}
    cover = combine.coverage(scn, dec, combine.integrated_attributes(scn, dec, cls)).first()
    assert (cover.source_attributes, cover.kept, cover.by_match, cover.missing) == (8, 8, 0, 0)


def test_corner_rules(spark):
    scn = declare(spark, "s", {"L": "a(k,m); b(n)->a; c(o)", "R": "x(k,n); y(o)->x"}, "a.k=x.k; b.n=x.n; c.o=y.o")
    # a and b merge with x: the reference between them becomes one to itself; a new reference inside the class is void
    dec = decisions_frame(spark, [(0, "a", "x", "merge"), (1, "b", "x", "merge"), (2, "b", "x", "left_has_right"), (3, "c", "y", "left_has_right"), (4, "c", "y", "right_has_left")])
    cls = settled(combine.components(scn.concepts, dec))
    edges = {(e.src, e.dst, e.label) for e in combine.integrated_edges(scn, dec, cls).collect()}
    assert edges == {("L.a", "L.a", "ref"), ("R.y", "L.a", "ref"), ("L.c", "R.y", "integrated"), ("R.y", "L.c", "integrated")}
    # of two opposing references the lower bit drops the attribute that the other concept has
    attrs = {(x.class_id, x.name) for x in combine.integrated_attributes(scn, dec, cls).collect()}
    assert ("L.c", "o") not in attrs and ("R.y", "o") in attrs


def test_two_edges_between_two_concepts(spark):
    scn = declare(spark, "s", {"L": "e(a)->d:is,d:has; d(b)", "R": "f(a)->g; g(b)"}, "e.a=f.a; d.b=g.b")
    got = {(r.root, r.concept_id, r.level): r.mass for r in similarity.walk_mass(scn).where("schema_id = 'L'").collect()}
    assert got[("e", "d", 1)] == pytest.approx(2 / 3)  # both edges carry a share


def test_a_chain_of_eight_references_loses_nothing(spark):
    left = "; ".join(f"l{i}(k{i})->l{i + 1}" for i in range(8)) + "; l8(k8)"
    right = "; ".join(f"r{i}(k{i})->r{i + 1}" for i in range(8)) + "; r8(k8)"
    scn = declare(spark, "s", {"L": left, "R": right}, "; ".join(f"l{i}.k{i}=r{i}.k{i}" for i in range(9)))
    got = {(r.left_id, r.right_id): (r.s_lr, r.s_rl) for r in similarity.similarity_table(scn).collect()}
    assert all(got[(f"l{i}", f"r{i}")] == (10**9, 10**9) for i in range(9)) and ("l0", "r8") in got


def test_only_referenced_concepts_count(spark):
    base = {"L": "a(x)->b; b(y)", "R": "c(x)->d; d(y)"}
    more = {"L": base["L"] + "; below(z)->a", "R": base["R"]}
    one, two = ({(r.left_id, r.right_id): (r.s_lr, r.s_rl) for r in similarity.similarity_table(declare(spark, "s", x, "a.x=c.x; b.y=d.y")).collect()} for x in (base, more))
    assert one == {k: v for k, v in two.items() if k[0] != "below"}


def test_fractional_directed_weights(spark):
    scn = declare(spark, "s", {"L": "a(x,y)", "R": "b(u,v)"}, "a.x=b.u")
    m = scn.matches.withColumns({"w_lr": F.lit(0.8), "w_rl": F.lit(0.3)})
    t = similarity.similarity_table(type(scn)(scn.concepts, scn.attributes, scn.edges, m)).first()
    assert (t.s_lr, t.s_rl) == (400_000_000, 150_000_000)
    assert {(r.w_lr, r.w_rl) for r in match.binarize(m, 0.5).collect()} == {(1.0, 0.0)}
    assert match.declared_matches(spark, [("s", "L", "a.x", "R", "b.u", 0.5, 0.25, "hand")]).first().w_rl == 0.25


def test_matchings_agree_with_all_vectors():
    r = random.Random(1)
    for _ in range(60):
        pairs = [(b, r.choice("abcd"), r.choice("wxyz"), r.randint(-6, 6)) for b in range(r.randint(0, 9))]
        want = []
        for m in range(1 << len(pairs)):
            bits = [b for b in range(len(pairs)) if m >> b & 1]
            if len({pairs[b][1] for b in bits}) == len(bits) == len({pairs[b][2] for b in bits}):
                want.append((sum(pairs[b][3] for b in bits), m, bits))
        k = r.choice([1, 5, 1000])
        assert baselines.matchings_in_order(pairs, k) == [(c, b) for c, _, b in sorted(want)[:k]]
    many = [(b, f"l{b // 6}", f"r{b % 6}", -(b * 37 % 101)) for b in range(36)]  # 2^36 vectors
    got = baselines.matchings_in_order(many, 20)
    assert len(got) == 20 and [c for c, _ in got] == sorted(c for c, _ in got)


def test_space_sizes_agree_with_all_vectors():
    r = random.Random(2)
    square = [("a", "w", "merge"), ("b", "w", "merge"), ("a", "x", "merge"), ("b", "x", "merge")]
    assert measures.space_size(square + [(f"c{i}", f"y{i}", "merge") for i in range(4)]) == 192
    for _ in range(40):
        pairs = list({(a, b): (a, b, c) for a, b, c in [(r.choice("abc"), r.choice("xyz"), r.choice(["merge", "left_has_right", "right_has_left", "none"])) for _ in range(r.randint(1, 7))]}.values())
        seen = set()
        for m in range(1 << len(pairs)):
            on = [p for i, p in enumerate(pairs) if m >> i & 1]
            up = {}

            def find(x):
                while up.setdefault(x, x) != x:
                    x = up[x]
                return x

            for a, b, act in on:
                if act == "merge":
                    x, y = sorted((find("L" + a), find("R" + b)))
                    up[y] = x
            nodes = {"L" + a for a, _, _ in pairs} | {"R" + b for _, b, _ in pairs}
            ends = [(find("L" + a), find("R" + b)) if act == "left_has_right" else (find("R" + b), find("L" + a)) for a, b, act in on if act.endswith(("right", "left"))]
            seen.add((frozenset((x, find(x)) for x in nodes), frozenset(e for e in ends if e[0] != e[1])))
        assert measures.space_size(pairs) == len(seen)


def test_the_plain_enumerator_queues_at_most_one_more_each_step():
    r = random.Random(3)
    for _ in range(50):
        d = sorted(r.randint(0, 50) for _ in range(r.randint(1, 8)))
        n = min(30, 2 ** len(d))
        got = measures.queue_growth(d, tuple(range(1, n + 1)))
        assert [g[0] for g in got] == list(range(1, n + 1)) and all(queued <= k for k, queued, _ in got)


def test_theta_outside_its_range_is_an_error(spark):
    corr = sc.example(spark)
    assert cost.bit_costs(corr, F.lit(0.5)).count() == 8
    with pytest.raises(Exception, match="costs stay within"):
        cost.bit_costs(corr, F.lit(1.5)).collect()


def test_a_threshold_of_zero_merges_every_used_pair(spark):
    corr = settled(similarity.correspondences(similarity.similarity_table(sc.scenario(spark, "nest"), levels=4)))
    costs = cost.bit_costs(corr)
    bits = topk.to_bits(topk.topk(costs, 4), costs)
    low = combine.decide(corr, bits, local_frame(spark, [("nest", 0)], "scenario_id string, lambda_units long"))
    assert {x.action for x in low.collect()} == {"merge"}
    high = combine.decide(corr, bits, local_frame(spark, [("nest", 10**9 + 1)], "scenario_id string, lambda_units long"))
    assert {(x.action, x.status) for x in high.collect()} == {("none", "unsatisfied")}


def test_three_schemas_are_integrated_at_once(spark):
    from rankmerge.model import ATTRIBUTES, CONCEPTS, EDGES, MATCHES, Scenario, match_rows, rows_of

    schemas = {"A": "p(k,n); q(m)->p", "B": "r(k,n); s(m)->r", "C": "t(k,n)"}
    con, att, edg = rows_of("three", schemas)
    rows = match_rows("three", "p.k=r.k; p.n=r.n; q.m=s.m", "A", "B") + match_rows("three", "p.k=t.k; p.n=t.n", "A", "C") + match_rows("three", "r.k=t.k; r.n=t.n", "B", "C")
    scn = Scenario(*(local_frame(spark, x, k) for x, k in ((con, CONCEPTS), (att, ATTRIBUTES), (edg, EDGES), (rows, MATCHES))))
    r = integrate.integrate(scn, 1)
    first = {x.class_id for x in r.classes.collect()}
    assert first == {"A.p", "A.q"}
    assert {(x.src, x.dst) for x in r.edges.collect()} == {("A.q", "A.p")}
    assert {x.name: len(x.provenance) for x in r.attributes.collect()} == {"k": 3, "n": 3, "m": 2}


def test_a_session_gives_whole_schemas(spark):
    s = integrate.Session.over(sc.scenario(spark, "party"), levels=2)
    cost1, one = s.next_schema()
    s.never(0)
    cost2, two = s.next_schema()
    assert cost2 >= cost1 and one != two and s.accept() == (1, 2) and "->" in one


def test_rendered_schemas(spark):
    r = integrate.integrate(sc.scenario(spark, "nest"), 1, levels=4)
    ddl, nested = integrate.rendered(r, "nest", 1)
    assert ddl.count("CREATE TABLE") == r.classes.select("class_id").distinct().count()
    assert "REFERENCES" in ddl and "array<struct<" in nested


def test_sketches(spark):
    a = spark.range(0, 2000).select(F.col("id").alias("x"))
    b = spark.range(1000, 3000).select(F.col("id").alias("y"))
    tables = {"a": (a, ["x"]), "b": (b, ["y"])}
    whole = {r.attr_id: r.sketch for r in match.bottom_k(tables, 200).collect()}
    assert {k: len(v) for k, v in whole.items()} == {"a.x": 200, "b.y": 200}
    parts = match.bottom_k({"a": (a.where("x < 700"), ["x"])}, 200).unionByName(match.bottom_k({"a": (a.where("x >= 700"), ["x"])}, 200))
    assert match.merge_sketches(parts, 200).first().sketch == whole["a.x"]
    est = {(r.left_attr, r.right_attr): r.containment for r in match.estimated_containment(match.bottom_k(tables, 200), 200).collect()}
    assert est[("a.x", "b.y")] == pytest.approx(0.5, abs=0.12)
    approx = {r.attr_id: r.distinct_values for r in match.profile(tables, approximate=True).collect()}
    assert approx["a.x"] == pytest.approx(2000, rel=0.1)


def test_matchers(spark):
    cols = local_frame(spark, [("a.x", "order_id", "bigint"), ("a.y", "name", "string"), ("a.z", "when", "timestamp")], "attr_id string, name string, data_type string")
    kinds = {(r.left_attr, r.right_attr) for r in match.match_types(cols, cols).collect()}
    assert kinds == {("a.x", "a.x"), ("a.y", "a.y"), ("a.z", "a.z")}
    names, types = match.match_names(cols, cols), match.match_types(cols, cols)
    for how, want in (("max", 1.0), ("mean", 1.0), ("weighted", 1.0)):
        got = {(r.left_attr, r.right_attr): r.score for r in match.combine_matches(names, types, how=how, weights=(0.7, 0.3)).collect()}
        assert got[("a.x", "a.x")] == pytest.approx(want)


def test_materialise_and_functions(spark):
    register(spark)
    assert spark.sql("SELECT kappa(1, 3) AS k").first().k == 0.25
    dim, fact = materialize.reference_split(spark.createDataFrame([(1, "a", None), (2, "a", None), (3, "b", "c")], "k int, s string, t string"), ["s", "t"], ["k"], "st")
    assert dim.count() == 2 and fact.join(dim, "st_id").count() == 3
    nested = ingest.graph_from_json(spark.createDataFrame([("a", '{"x":1,"y":2}'), ("a", '{"x":3}')], "t string, j string"), "j", ["t"])
    assert {(r.key, r.n) for r in nested.collect()} == {("x", 2), ("y", 1)}


def test_versions_as_of(spark):
    at = lambda d, h: dt.datetime(2024, 1, d, h)
    events = spark.createDataFrame([(i, t, at(d, h)) for i, (t, d, h) in enumerate([("a", 1, 5), ("a", 1, 9), ("a", 3, 1), ("a", 5, 1), ("b", 2, 2), ("b", 9, 9)])], "event_id long, event_type string, ts timestamp")
    versions = spark.createDataFrame([("a", at(1, 6), "v1"), ("a", at(3, 2), "v2"), ("a", at(4, 0), "v3"), ("b", at(2, 2), "w1")], "event_type string, valid_from timestamp, version string")
    assert {r.event_id: r.version for r in drift.version_at(events, versions).collect()} == {0: None, 1: "v1", 2: "v1", 3: "v3", 4: "w1", 5: "w1"}


def test_streamed_keys_are_the_batch_keys(spark, tmp_path):
    rows = [(i, dt.datetime(2024, 1, 1 + i // 40, i % 24), "abc"[i % 3], '{"k":1,"x":2}' if i % 2 else '{"k":1}') for i in range(120)]
    late = [(999, dt.datetime(2024, 3, 1), "a", '{"end":1}')]  # moves the watermark past all windows
    spark.createDataFrame(rows + rows[:10] + late, "event_id long, ts timestamp, event_type string, props string").write.parquet(f"{tmp_path}/in")
    schema = spark.read.parquet(f"{tmp_path}/in").schema
    got = []
    drift.run_available(drift.stream_keys(spark, f"{tmp_path}/in", schema), f"{tmp_path}/ck", lambda df, _: got.extend(map(tuple, df.collect())))
    batch = drift.keys_by_day(spark.createDataFrame(rows, schema))
    want = {(r.day, r.event_type, r.key): r.n for r in batch.collect()}
    assert {(s.date(), t, k): n for s, t, k, n in got if k != "end"} == want
    cover = drift.day_similarity(spark.createDataFrame(rows, schema))
    assert all(0 < r.coverage <= 1 for r in cover.collect())


def test_no_pairs_in_set_distance_plans(spark, tmp_path):
    from rankmerge.plans.queries import QUERIES

    spark.createDataFrame([(i, [float(i), 1.0], i % 3) for i in range(30)], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    out = QUERIES["hausdorff_embeddings_mean"](spark, str(tmp_path))
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan
    assert out.count() == 6
