"""Registered queries: each method, variant, baseline, measure and workload over the given tables, with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import scenarios as sc
from ..functions import cosine_distance, kappa
from ..model import Scenario, local_frame, settled
from ..operators import baselines, combine, cost, lam, measures, similarity, topk
from ..shipping import ship
from ..sources import ingest, match
from ..streaming import drift
from . import integrate, materialize, oracles as o

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
TABLES = {
    "star": ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"), "party": ("nation", "customer", "supplier"), "split": ("part",),
    "text": ("documents", "labels", "benchmark"), "nest": ("region", "nation", "customer", "orders", "lineitem"), "cycle": (),
}
K = 10


def read(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def checked(spark: SparkSession, d: str, name: str) -> Scenario:
    """A declared pair whose left attributes are compared with the tables' own columns (key prefixes taken off)."""
    from ..model import parse_schema

    for concept, attrs, _ in parse_schema(sc.DECLARED[name][0]):
        if concept in TABLES[name]:
            have = {c if concept in ("documents", "labels", "benchmark") else c.split("_", 1)[-1] for c in read(spark, d, concept).columns}
            if not set(attrs) <= have:
                raise ValueError(f"{concept} lacks {set(attrs) - have}")
    return sc.scenario(spark, name)


def measured(spark: SparkSession, d: str, name: str) -> Scenario:
    """A declared pair whose matches are weighed by the values of all rows of its tables."""
    checked(spark, d, name)
    return sc.measured(spark, name, {t: read(spark, d, t) for t in TABLES[name]})


def corr_of(spark: SparkSession, d: str, name: str, scn: Scenario | None = None, **kw) -> DataFrame:
    how = {k: kw.pop(k) for k in ("how", "min_und", "weight") if k in kw}
    return settled(similarity.correspondences(similarity.similarity_table(scn or checked(spark, d, name), levels=kw.pop("levels", sc.LEVELS[name]), **kw), **how))


def register(name: str, sql: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return put


def top_rows(costs: DataFrame, rows: DataFrame) -> DataFrame:
    """rank, delta, flipped bits, cost."""
    pos = topk._movable(costs).select("scenario_id", "pos", "bit")
    named = rows.select("scenario_id", "rank", F.explode("flips").alias("pos")).join(pos, ["scenario_id", "pos"]).groupBy("scenario_id", "rank").agg(F.array_join(F.transform(F.array_sort(F.collect_list("bit")), lambda b: b.cast("string")), ",").alias("flipped"))
    out = topk.with_costs(rows, costs).join(named, ["scenario_id", "rank"], "left")
    return out.select("rank", "delta", F.coalesce("flipped", F.lit("")).alias("flipped"), "cost_units", F.round("cost", 6).alias("cost"))


def ranked(spark: SparkSession, d: str, name: str, k: int = K, **kw) -> tuple[DataFrame, DataFrame, DataFrame]:
    corr = corr_of(spark, d, name, **kw)
    costs = cost.bit_costs(corr)
    return corr, costs, settled(topk.to_bits(settled(topk.topk(costs, k)), costs))


# --- schemas and matches

STAR_KEYS = [("nation", ["n_regionkey"], "region"), ("customer", ["c_nationkey"], "nation"), ("supplier", ["s_nationkey"], "nation"), ("orders", ["o_custkey"], "customer"), ("lineitem", ["l_orderkey"], "orders"), ("lineitem", ["l_partkey"], "part"), ("lineitem", ["l_suppkey"], "supplier")]


def star_graph(spark: SparkSession, d: str, keys: list = STAR_KEYS) -> Scenario:
    return ingest.graph_from_struct(spark, "star", {"core": ({t: read(spark, d, t).schema for t in TABLES["star"]}, keys)})


_FK = o.values([(t, c[0], r) for t, c, r in STAR_KEYS])
PRIMARY = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "orders": "o_orderkey", "part": "p_partkey", "supplier": "s_suppkey"}
_HELD = "fk(tab, col, ref) AS (" + " UNION ALL ".join(f"SELECT '{t}', '{c[0]}', '{r}' WHERE EXISTS (SELECT 1 FROM {t} WHERE {c[0]} IS NOT NULL) AND NOT EXISTS (SELECT 1 FROM {t} WHERE {c[0]} IS NOT NULL AND {c[0]} NOT IN (SELECT {PRIMARY[r]} FROM {r} WHERE {PRIMARY[r]} IS NOT NULL))" for t, c, r in STAR_KEYS) + ")"
_COLS = f"""WITH fk(tab, col, ref) AS {_FK}, col AS (SELECT table_name AS tab, column_name AS col FROM information_schema.columns WHERE table_name IN {TABLES['star']}),
g AS (SELECT tab, (SELECT count(*) FROM col c WHERE c.tab = t.tab AND NOT EXISTS (SELECT 1 FROM fk WHERE fk.tab = c.tab AND fk.col = c.col)) AS n_attr, (SELECT count(*) FROM fk WHERE fk.tab = t.tab) AS n_has FROM (SELECT DISTINCT tab FROM col) t)"""


@register("concept_graph_star", _COLS.replace(f"fk(tab, col, ref) AS {_FK}", _HELD) + " SELECT tab AS concept_id, CAST(n_attr AS INTEGER) AS n_attr, CAST(n_has AS INTEGER) AS n_has FROM g")
def _(spark, d):
    """References are the declared keys whose values, of all rows, the table referred to has; other key columns are attributes."""
    tables = {}
    for t, c, r in STAR_KEYS:
        for name, col in ((t, c[0]), (r, PRIMARY[r])):
            tables.setdefault(name, []).append(col)
    found = match.value_containment({t: (read(spark, d, t), list(dict.fromkeys(cols))) for t, cols in tables.items()}).where("containment >= 1")
    holds = {(x.left_attr, x.right_attr) for x in found.select("left_attr", "right_attr").collect()}  # pairs of columns: metadata
    keys = [k for k in STAR_KEYS if (f"{k[0]}.{k[1][0]}", f"{k[2]}.{PRIMARY[k[2]]}") in holds]
    return star_graph(spark, d, keys).concepts.select("concept_id", "n_attr", "n_has")


@register("roots_star", _COLS + " SELECT tab AS concept_id FROM g WHERE n_has = 0")
def _(spark, d):
    return similarity.roots(star_graph(spark, d)).select("concept_id")


@register("validate_cycle", f"WITH RECURSIVE {o.graph('cycle')}, r AS (SELECT side, src, dst FROM ref UNION SELECT r.side, r.src, f.dst FROM r JOIN ref f ON f.side = r.side AND f.src = r.dst) SELECT 'cycle' AS issue, side AS schema_id, src AS name FROM r WHERE src = dst")
def _(spark, d):
    return ingest.validate(checked(spark, d, "cycle")).select("issue", "schema_id", "name")


KEY_COLUMNS = {"region": ["r_regionkey"], "nation": ["n_nationkey", "n_regionkey"], "customer": ["c_custkey", "c_nationkey"], "supplier": ["s_suppkey", "s_nationkey"], "part": ["p_partkey"], "orders": ["o_orderkey", "o_custkey"], "lineitem": ["l_orderkey", "l_partkey", "l_suppkey"], "events": ["user_id"], "documents": ["doc_id"], "labels": ["doc_id"]}
UNIQUE = ["region.r_regionkey", "nation.n_nationkey", "customer.c_custkey", "supplier.s_suppkey", "part.p_partkey", "orders.o_orderkey", "documents.doc_id"]
_VALUES = " UNION ALL ".join(f"SELECT '{t}.{c}' AS attr, CAST({c} AS VARCHAR) AS v FROM {t}" for t, cols in KEY_COLUMNS.items() for c in cols)
_CONTAIN = f"""WITH v AS ({_VALUES}), u AS (SELECT DISTINCT attr, v FROM v WHERE v IS NOT NULL), n AS (SELECT attr, count(*) AS n FROM u GROUP BY attr),
c AS (SELECT a.attr AS left_attr, b.attr AS right_attr, count(*) AS shared FROM u a JOIN u b ON a.v = b.v AND a.attr <> b.attr GROUP BY ALL),
k AS (SELECT left_attr, right_attr, shared, shared / n AS containment FROM c JOIN n ON n.attr = left_attr)"""


def key_tables(spark: SparkSession, d: str) -> dict:
    return {t: (read(spark, d, t), cols) for t, cols in KEY_COLUMNS.items()}


@register("value_containment", _CONTAIN + " SELECT left_attr, right_attr, shared, round(containment, 6) AS containment FROM k")
def _(spark, d):
    return match.value_containment(key_tables(spark, d)).withColumn("containment", F.round("containment", 6))


@register("fk_inference", _CONTAIN + f", bare AS (SELECT *, regexp_replace(split_part(left_attr, '.', 2), '^[a-z]{{1,2}}_', '') AS l, regexp_replace(split_part(right_attr, '.', 2), '^[a-z]{{1,2}}_', '') AS r FROM k WHERE containment >= 1 AND right_attr IN {tuple(UNIQUE)}), q AS (SELECT attr FROM v GROUP BY attr HAVING count(*) = count(DISTINCT v)) SELECT left_attr, right_attr FROM bare WHERE l = r AND right_attr IN (SELECT attr FROM q)")
def _(spark, d):
    return match.infer_fks(key_tables(spark, d), UNIQUE)


EVERY_TABLE = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
#: What the SQL lists; the query takes every column that the tables have.
_COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment", "supplier": "s_suppkey s_name s_nationkey s_acctbal",
    "part": "p_partkey p_name p_brand p_type p_size p_retailprice", "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate", "events": "event_id ts user_id event_type value props",
    "documents": "doc_id text lang source n_chars", "embeddings": "vec_id label", "pages": "page_id url html", "benchmark": "item_id text", "labels": "doc_id quality toxic", "conversations": "conv_id turn role text",
}
#: Columns whose text form differs between engines: counted, without extremes.
_PLAIN = ("double", "timestamp", "timestamp_ntz", "float")
_FORMS = {"c_acctbal", "s_acctbal", "p_retailprice", "o_totalprice", "o_orderdate", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate", "ts", "value"}


def _profile_sql(t: str, c: str) -> str:
    ends = "CAST(NULL AS VARCHAR) AS least, CAST(NULL AS VARCHAR) AS greatest" if c in _FORMS else f"min(CAST({c} AS VARCHAR)) AS least, max(CAST({c} AS VARCHAR)) AS greatest"
    return f"SELECT '{t}.{c}' AS attr_id, count(*) AS rows, count(*) FILTER ({c} IS NULL) AS nulls, count(DISTINCT {c}) AS distinct_values, {ends} FROM {t}"


@register("column_profile", " UNION ALL ".join(_profile_sql(t, c) for t, cols in _COLUMNS.items() for c in cols.split()))
def _(spark, d):
    """Every column of every table but the embeddings' vector, from the tables' schemas."""
    tables = {t: read(spark, d, t) for t in EVERY_TABLE}
    kinds = {f"{t}.{f.name}": f.dataType.simpleString() for t, df in tables.items() for f in df.schema}
    out = match.profile({t: (df, [c for c in df.columns if (t, c) != ("embeddings", "embedding")]) for t, df in tables.items()})
    plain = F.col("attr_id").isin(*[a for a, k in kinds.items() if k in _PLAIN])
    return out.withColumns({c: F.when(~plain, F.col(c)) for c in ("least", "greatest")})


_NAMES = {t: cols for t, cols in KEY_COLUMNS.items() if t in ("nation", "customer", "supplier", "orders", "lineitem")}
_NAME_SQL = "WITH nm(attr, name) AS " + o.values([(f"{t}.{c}", c) for t, cols in _NAMES.items() for c in cols]) + """, t AS (SELECT attr, list_distinct(list_filter(regexp_split_to_array(lower(name), '[^a-z0-9]+'), lambda x: x <> '')) AS w FROM nm),
m AS (SELECT a.attr AS left_attr, b.attr AS right_attr, len(list_intersect(a.w, b.w)) / len(list_distinct(list_concat(a.w, b.w))) AS score FROM t a, t b)"""


@register("name_match", _NAME_SQL + " SELECT left_attr, right_attr, round(score, 6) AS score FROM m WHERE score > 0")
def _(spark, d):
    names = named_columns(spark, d)
    return match.match_names(names, names).withColumn("score", F.round("score", 6))


def named_columns(spark: SparkSession, d: str) -> DataFrame:
    rows = [(f"{t}.{c}", c, read(spark, d, t).schema[c].dataType.simpleString()) for t, cols in _NAMES.items() for c in cols]
    return local_frame(spark, rows, "attr_id string, name string, data_type string")


@register("matcher_combined", _NAME_SQL + ", " + _CONTAIN[5:].replace(f"({_VALUES})", "(" + " UNION ALL ".join(f"SELECT '{t}.{c}' AS attr, CAST({c} AS VARCHAR) AS v FROM {t}" for t, cols in _NAMES.items() for c in cols) + ")") + ", e AS (SELECT left_attr, right_attr, score FROM m WHERE score > 0 UNION ALL SELECT left_attr, right_attr, containment FROM k) SELECT left_attr, right_attr, round(sum(score) / 2, 6) AS score FROM e GROUP BY ALL")
def _(spark, d):
    names = named_columns(spark, d)
    v = match.value_containment({t: (read(spark, d, t), cols) for t, cols in _NAMES.items()}).withColumnRenamed("containment", "score")
    return match.combine_matches(match.match_names(names, names), v, how="mean").withColumn("score", F.round("score", 6))


# --- similarity


@register("kappa_curve", "SELECT a AS alpha, delta, round(a / (a + delta), 6) AS kappa FROM (SELECT DISTINCT CAST(json_extract(props, '$.k') AS INTEGER) % 8 AS delta FROM events), (VALUES (1.0::DOUBLE), (2.0), (5.0), (10.0)) t(a)")
def _(spark, d):
    delta = read(spark, d, "events").select((F.get_json_object("props", "$.k").cast("int") % 8).alias("delta")).distinct()
    return delta.select("delta", F.explode(F.array(*map(F.lit, (1.0, 2.0, 5.0, 10.0)))).alias("alpha")).select("alpha", "delta", F.round(kappa(F.col("alpha"), F.col("delta")), 6).alias("kappa"))


_HAUS = """WITH e AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
p AS (SELECT a.label AS left_set, a.vec_id, b.label AS right_set, min(least(1, greatest(0, 1 - list_cosine_similarity(a.v, b.v)))) AS d FROM e a JOIN e b ON a.label <> b.label GROUP BY ALL)
SELECT left_set, right_set, round({agg}(d), 5) AS distance FROM p GROUP BY ALL"""


def _hausdorff(how: str):
    def run(spark, d):
        """Every vector against every other label's, by blocks: a row a vector and label leaves the tasks, no pairs."""
        ship(spark)
        dist = similarity.nearest_vectors(read(spark, d, "embeddings").select(F.col("label").alias("left_set"), F.col("vec_id").alias("obj"), F.col("embedding").alias("v")))
        return similarity.directed_hausdorff(dist, "left_set", "obj", "right_set", how).select("left_set", "right_set", F.round("distance", 5).alias("distance"))

    return run


for _how, _agg in (("mean", "avg"), ("max", "max"), ("min", "min"), ("median", "median")):
    register(f"hausdorff_embeddings_{_how}", _HAUS.format(agg=_agg))(_hausdorff(_how))


def text_words() -> Column:
    return F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), "[^a-z]+"), lambda w: w != "")


def source_distances(t: DataFrame) -> DataFrame:
    """t: source, doc_id, w (distinct words), and maybe lang, which decides what is packed together and no distance."""
    ship(t.sparkSession)
    dist = similarity.nearest_sets(t.select(F.col("source").alias("left_set"), F.col("doc_id").alias("obj"), F.col("w").alias("words"), *([F.col("lang").alias("like")] if "lang" in t.columns else [])))
    return similarity.directed_hausdorff(dist, "left_set", "obj", "right_set").select("left_set", "right_set", F.round("distance", 5).alias("distance"))


@register("hausdorff_source_tokens")
def _(spark, d):
    """All sources, all languages, whole texts. All pairs are too many for SQL; tests compare with brute force."""
    return source_distances(read(spark, d, "documents").select("source", "doc_id", F.array_distinct(text_words()).alias("w"), "lang"))


@register("walk_mass_star", f"WITH RECURSIVE {o.graph('star')}, {o.walks(4)} SELECT side AS schema_id, root, level, concept AS concept_id, round(sum(mass), 6) AS mass FROM walk GROUP BY ALL")
def _(spark, d):
    return similarity.walk_mass(checked(spark, d, "star"), 4).select("schema_id", "root", "level", "concept_id", F.round("mass", 6).alias("mass"))


def _directed(name, **kw):
    return lambda spark, d: corr_of(spark, d, name, **kw).select("bit", "left_id", "right_id", "s_lr", "s_rl", "s_und")


for _name in ("star", "nest", "text", "party", "split", "cycle"):
    register(f"directed_similarity_{_name}", o.similarity(_name) + " SELECT * FROM corr")(_directed(_name))
#: The cycle's query has the levels that its SQL has; this one goes on until less than half a unit is under way.
register("directed_similarity_cycle_converged")(_directed("cycle", levels=None))
register("similarity_nopenalty_star", o.similarity("star", None) + " SELECT * FROM corr")(_directed("star", alpha=None))
for _a in (2.0, 5.0):
    register(f"similarity_alpha_{int(_a)}_star", o.similarity("star", _a) + " SELECT * FROM corr")(_directed("star", alpha=_a))
for _how, _und in (("min", "least(s_lr, s_rl)"), ("avg", "floor((s_lr + s_rl) / 2)"), ("wavg", "floor(s_lr * 0.25::DOUBLE + s_rl * 0.75::DOUBLE)"), ("max", "greatest(s_lr, s_rl)"), ("product", "floor(s_lr::DOUBLE * s_rl / 1000000000)")):
    register(f"undirected_{_how}", o.similarity("star", und=_und) + " SELECT bit, left_id, right_id, s_und FROM corr")(lambda spark, d, h=_how: corr_of(spark, d, "star", how=h, weight=0.25).select("bit", "left_id", "right_id", "s_und"))


# --- costs and rankings


@register("bit_costs_star", o.measured("star") + o.ranking(K) + " SELECT bit, c0, c1 FROM cost")
def _(spark, d):
    return cost.bit_costs(corr_of(spark, d, "star", measured(spark, d, "star"))).select("bit", "c0", "c1")


@register("bit_costs_theta", o.measured("star") + o.ranking(K, (0.5, 0.25)) + " SELECT bit, c0, c1 FROM cost")
def _(spark, d):
    return cost.bit_costs(corr_of(spark, d, "star", measured(spark, d, "star")), 0.5, 0.25).select("bit", "c0", "c1")


@register("bit_costs_theta_by_bit", o.measured("star") + " SELECT bit, CAST(floor(s_und * CASE WHEN bit % 2 = 0 THEN 0.5::DOUBLE ELSE 1.0::DOUBLE END) AS BIGINT) AS c0, CAST(floor((1000000000 - s_und) * CASE WHEN left_id = right_id THEN 0.25::DOUBLE ELSE 0.75::DOUBLE END) AS BIGINT) AS c1 FROM corr")
def _(spark, d):
    keep = F.when(F.col("bit") % 2 == 0, F.lit(0.5)).otherwise(F.lit(1.0))
    return cost.bit_costs(corr_of(spark, d, "star", measured(spark, d, "star")), keep, F.when(F.col("left_id") == F.col("right_id"), F.lit(0.25)).otherwise(F.lit(0.75))).select("bit", "c0", "c1")


_KEPT = "CASE WHEN least(s_lr, s_rl) >= 600000000 THEN least(s_lr, s_rl) ELSE greatest(s_lr, s_rl) END"


@register("bit_costs_merge_or_reference", o.measured("star") + f" SELECT bit, {_KEPT} AS c0, least(1000000000, 1000000000 - {_KEPT} + CASE WHEN least(s_lr, s_rl) >= 600000000 THEN 0 ELSE 50000000 END) AS c1 FROM corr")
def _(spark, d):
    return cost.bit_costs(corr_of(spark, d, "star", measured(spark, d, "star")), cost=cost.merge_or_reference(600_000_000, 50_000_000)).select("bit", "c0", "c1")


@register("optimal_star", o.similarity("star") + o.ranking(1) + " SELECT bit, used FROM bits")
def _(spark, d):
    return ranked(spark, d, "star", 1)[2].select("bit", "used")


@register("flip_costs_star", o.similarity("star") + o.ranking(1) + " SELECT bit, best, delta, pos FROM flip")
def _(spark, d):
    return cost.flip_costs(cost.bit_costs(corr_of(spark, d, "star"))).select("bit", "best", "delta", "pos")


for _x, _label in ((611, "fig7"), (527, "fig8")):
    def _example(spark, d, x=_x):
        c = cost.bit_costs(sc.example(spark, x))
        return top_rows(c, settled(topk.topk(c, 14)))

    register(f"topk_example_{_label}", o.example(_x) + o.ranking(14) + o.TOP)(_example)


@register("assignment_cost_example", o.measured("star") + o.ranking(6) + " SELECT rank, round((base + delta) / n / 1e9, 6) AS cost FROM asg, base")
def _(spark, d):
    """The measured pair's six best assignments; the literal running example has no table (tests keep it)."""
    c = settled(cost.bit_costs(corr_of(spark, d, "star", measured(spark, d, "star"))))
    return cost.assignment_cost(topk.to_bits(topk.topk(c, 6), c), c).select("rank", F.round("cost", 6).alias("cost"))


def _top(name, method, k=K):
    def run(spark, d):
        c = cost.bit_costs(corr_of(spark, d, name))
        return top_rows(c, settled(method(c, k)))

    return run


for _label, _method in (("topk_star", topk.topk_fold), ("topk_relational_star", topk.topk_relational), ("topk_lazy_star", topk.topk_lazy)):
    register(_label, o.similarity("star") + o.ranking(K) + o.TOP)(_top("star", _method))
register("exhaustive_party", o.similarity("party") + o.ranking(K) + o.TOP)(_top("party", topk.topk_exhaustive))
for _name in ("nest", "text", "split"):
    register(f"topk_{_name}", o.similarity(_name) + o.ranking(8) + o.TOP)(_top(_name, topk.topk_fold, 8))


@register("topk_synth", o.synthetic(40) + """, low AS (SELECT * FROM flip WHERE pos < 7), n AS (SELECT id, count(*) AS n FROM low GROUP BY id),
mask AS (SELECT id, unnest(range(CAST(power(2, n) AS BIGINT))) AS mask FROM n),
sums AS (SELECT m.id, mask, CAST(coalesce(sum(CASE WHEN (mask >> pos) & 1 = 1 THEN delta END), 0) AS BIGINT) AS delta FROM mask m JOIN low l ON l.id = m.id GROUP BY ALL)
SELECT lpad(CAST(id AS VARCHAR), 6, '0') AS scenario_id, CAST(rank AS INTEGER) AS rank, delta FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY delta, mask) AS rank FROM sums) WHERE rank <= 8""")
def _(spark, d):
    return topk.topk_fold(cost.bit_costs(sc.synthetic(spark, 40)), 8).select("scenario_id", "rank", "delta")


@register("topk_constrained_star", o.similarity("star") + o.ranking(8, fixed={0: True, 5: False, 31: False}) + o.TOP)
def _(spark, d):
    c = cost.constrain(cost.bit_costs(corr_of(spark, d, "star")), local_frame(spark, [("star", 0, True), ("star", 5, False), ("star", 31, False)], "scenario_id string, bit int, verdict boolean"))
    return top_rows(c, settled(topk.topk(c, 8)))


_ALL = ", m AS (SELECT unnest(range(512)) AS mask), v AS (SELECT mask, sum(CASE WHEN (mask >> bit) & 1 = 1 THEN 1000000000 - s_und ELSE s_und END) AS cost_units, coalesce(string_agg(CASE WHEN (mask >> bit) & 1 = 1 THEN CAST(bit AS VARCHAR) END, ',' ORDER BY bit), '') AS bits, count(DISTINCT CASE WHEN (mask >> bit) & 1 = 1 THEN left_id END) AS l, count(DISTINCT CASE WHEN (mask >> bit) & 1 = 1 THEN right_id END) AS r, count(*) FILTER ((mask >> bit) & 1 = 1) AS n FROM m, corr GROUP BY mask)"


def _assigned(f):
    return lambda spark, d: f(corr_of(spark, d, "party"), K).select("rank", F.array_join(F.transform("bits", lambda b: b.cast("string")), ",").alias("bits"), "cost_units")


register("topk_one_to_one_party", o.similarity("party") + _ALL + f" SELECT CAST(rank AS INTEGER) AS rank, bits, CAST(cost_units AS BIGINT) AS cost_units FROM (SELECT *, row_number() OVER (ORDER BY cost_units, mask) AS rank FROM v WHERE l = n AND r = n) WHERE rank <= {K}")(_assigned(baselines.topk_one_to_one))
register("topk_one_to_one_star")(lambda spark, d: baselines.topk_one_to_one(corr_of(spark, d, "star"), K).select("rank", F.array_join(F.transform("bits", lambda b: b.cast("string")), ",").alias("bits"), "cost_units"))
register("topk_one_to_many_party", o.similarity("party") + _ALL + f" SELECT CAST(rank AS INTEGER) AS rank, bits, CAST(cost_units AS BIGINT) AS cost_units FROM (SELECT *, row_number() OVER (ORDER BY cost_units, CAST(string_split(nullif(bits, ''), ',') AS INTEGER[]) NULLS FIRST) AS rank FROM v WHERE r = n) WHERE rank <= {K}")(_assigned(baselines.topk_one_to_many))
register("unranked_party", o.similarity("party") + _ALL + f" SELECT CAST(mask + 1 AS INTEGER) AS rank, bits FROM v WHERE mask < {K}")(
    lambda spark, d: baselines.unranked(cost.bit_costs(corr_of(spark, d, "party")), K).select("rank", F.array_join(F.transform(F.array_sort("flips"), lambda b: b.cast("string")), ",").alias("bits")))
register("ablation_avg_star", o.measured("star", und="floor((s_lr + s_rl) / 2)") + o.ranking(K) + " SELECT rank, delta FROM asg")(lambda spark, d: baselines.ablation(corr_of(spark, d, "star", measured(spark, d, "star")), "avg", K).select("rank", "delta"))


# --- thresholds and stability


@register("lambda_tuned_star", o.similarity("star") + o.ranking(K) + " SELECT lambda_units FROM lam")
def _(spark, d):
    corr, _, bits = ranked(spark, d, "star")
    return lam.tune_lambda(corr, bits).select("lambda_units")


@register("lambda_by_k_star", o.similarity("star") + o.ranking(K) + " SELECT a.rank, min(greatest(s_lr, s_rl)) AS lambda_units FROM asg a JOIN bits b ON b.rank <= a.rank AND used JOIN corr USING (bit) GROUP BY a.rank")
def _(spark, d):
    corr, _, bits = ranked(spark, d, "star")
    return lam.lambda_by_k(corr, bits).select("rank", "lambda_units")


@register("bit_frequency_star", o.measured("star") + o.ranking(K) + f" SELECT bit, count(*) FILTER (used) AS uses, round(count(*) FILTER (used) / {K}, 6) AS frequency FROM bits GROUP BY bit")
def _(spark, d):
    return lam.bit_frequency(ranked(spark, d, "star", scn=measured(spark, d, "star"))[2]).select("bit", "uses", F.round("frequency", 6).alias("frequency"))


@register("lambda_stable_star", o.similarity("star") + o.ranking(13) + " , f AS (SELECT bit FROM bits GROUP BY bit HAVING count(*) FILTER (used) >= 0.5 * count(*)) SELECT min(greatest(s_lr, s_rl)) AS lambda_units FROM corr WHERE bit IN (SELECT bit FROM f)")
def _(spark, d):
    corr, _, bits = ranked(spark, d, "star", 13)
    return lam.tune_lambda_stable(corr, bits).select("lambda_units")


_STABLE = ", f AS (SELECT bit FROM bits GROUP BY bit HAVING count(*) FILTER (used) >= 0.5 * count(*)), sl AS (SELECT min(greatest(s_lr, s_rl)) AS stable_units FROM corr WHERE bit IN (SELECT bit FROM f))"


@register("lambda_tuned_and_stable_star", o.similarity("star") + o.ranking(13) + _STABLE + " SELECT lambda_units, stable_units FROM lam, sl")
def _(spark, d):
    corr, _, bits = ranked(spark, d, "star", 13)
    return lam.tune_lambda(corr, bits).join(lam.tune_lambda_stable(corr, bits).withColumnRenamed("lambda_units", "stable_units"), "scenario_id").select("lambda_units", "stable_units")


@register("decisions_stable_star", o.similarity("star") + o.ranking(13) + _STABLE + f", act AS (SELECT rank, bit, left_id, right_id, {o.ACTION.replace('lambda_units', 'stable_units')} AS action FROM bits JOIN corr USING (bit), sl WHERE used AND rank <= {K}) SELECT *, CASE WHEN action = 'none' THEN 'unsatisfied' ELSE 'applied' END AS status FROM act")
def _(spark, d):
    """The threshold comes from the stable bits of 13 ranks; the ranking asked for is made anew with it."""
    r = integrate.integrate(checked(spark, d, "star"), K, lam="stable", k_prime=13, levels=sc.LEVELS["star"])
    return r.decisions.select("rank", "bit", "left_id", "right_id", "action", "status")


@register("stability_curve_synth")
def _(spark, d):
    c = cost.bit_costs(sc.synthetic(spark, 100))
    # bits above the 99 lowest positions never flip within 100 ranks: their frequency does not move
    rows = settled(topk.topk_fold(c, 100))
    low = topk._movable(c).where("pos < 99 or best")
    return lam.stability_curve(topk.to_bits(rows, low.select("scenario_id", "bit", "c0", "c1"))).select("k", F.round("drift", 6).alias("drift"))


_GRID = (1, 4, 8)


@register("stability_curve_small", o.synthetic(40) + """, low AS (SELECT * FROM flip WHERE pos < 7), n AS (SELECT id, count(*) AS n FROM low GROUP BY id),
mask AS (SELECT id, unnest(range(CAST(power(2, n) AS BIGINT))) AS mask FROM n),
sums AS (SELECT m.id, mask, CAST(coalesce(sum(CASE WHEN (mask >> pos) & 1 = 1 THEN delta END), 0) AS BIGINT) AS delta FROM mask m JOIN low l ON l.id = m.id GROUP BY ALL),
r AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY delta, mask) AS rank FROM sums),
u AS (SELECT f.id, f.bit, rank, best <> (pos < 7 AND (mask >> least(pos, 60)) & 1 = 1) AS used FROM flip f JOIN r ON r.id = f.id AND rank <= 8),
c AS (SELECT id, bit, count(*) FILTER (used AND rank <= 1) AS u1, count(*) FILTER (used AND rank <= 4) AS u4, count(*) FILTER (used AND rank <= 8) AS u8 FROM u GROUP BY ALL),
s AS (SELECT 4 AS k, abs(u4 / 4 - u1) AS x FROM c WHERE u4 > 0 OR u1 > 0 UNION ALL SELECT 8, abs(u8 / 8 - u4 / 4) FROM c WHERE u8 > 0 OR u4 > 0)
SELECT k, round(avg(x), 6) AS drift FROM s GROUP BY k""")
def _(spark, d):
    c = cost.bit_costs(sc.synthetic(spark, 40))
    return lam.stability_curve(topk.to_bits(topk.topk_fold(c, 8), c), _GRID).select("k", F.round("drift", 6).alias("drift"))


# --- combination


def decided(spark, d, name="star", k=K, lam_units=None, rules="merge_has", scn=None):
    corr, _, bits = ranked(spark, d, name, k, scn=scn)
    chosen = lam.tune_lambda(corr, bits)
    if lam_units is not None:
        chosen = chosen.withColumn("lambda_units", F.lit(lam_units))
    return settled(combine.decide(corr, bits, chosen, rules))


def _decision_query(**kw):
    return lambda spark, d: decided(spark, d, **kw).select("rank", "bit", "left_id", "right_id", "action")


register("decisions_star", o.similarity("star") + o.ranking(K) + o.decisions() + " SELECT * FROM dec")(_decision_query())
register("decisions_star_first", o.similarity("star") + o.ranking(1) + o.decisions() + " SELECT * FROM dec")(_decision_query(k=1))
register("merge_only_star", o.similarity("star") + o.ranking(K) + o.decisions(rules="'merge'") + " SELECT * FROM dec")(_decision_query(rules="merge_only"))
register("has_only_star", o.similarity("star") + o.ranking(K) + o.decisions(rules="CASE WHEN s_lr >= s_rl THEN 'right_has_left' ELSE 'left_has_right' END") + " SELECT * FROM dec")(_decision_query(rules="has_only"))
register("union_star", o.similarity("star") + o.ranking(K) + o.decisions(rules="'none'") + " SELECT * FROM dec")(_decision_query(rules="union"))
for _l in (53, 60, 63, 70):
    def _at(spark, d, l=_l):
        corr = sc.example(spark)
        c = cost.bit_costs(corr)
        bits = topk.to_bits(topk.topk(c, 1), c)
        return combine.decide(corr, bits, local_frame(spark, [("example", l * 10_000_000)], "scenario_id string, lambda_units long")).select("rank", "bit", "left_id", "right_id", "action")

    register(f"decisions_example_lambda_{_l}", o.example(611) + o.ranking(1) + o.decisions(_l * 10_000_000) + " SELECT * FROM dec")(_at)


@register("merge_components_star", o.similarity("star") + o.ranking(K) + o.decisions() + o.CLASSES + " SELECT rank, node, class_id FROM cls")
def _(spark, d):
    c = settled(combine.components(checked(spark, d, "star").concepts, decided(spark, d)))
    return c.select("rank", F.concat_ws(".", "schema_id", "concept_id").alias("node"), "class_id")


def _integrated(spark, d, what):
    scn, dec = checked(spark, d, "star"), decided(spark, d)
    return what(scn, dec, settled(combine.components(scn.concepts, dec)))


@register("integrated_edges_star", o.similarity("star") + o.ranking(K) + o.decisions() + o.CLASSES + o.EDGES + " SELECT rank, src, dst, label, origin FROM edge")
def _(spark, d):
    return _integrated(spark, d, combine.integrated_edges).select("rank", "src", "dst", "label", "origin")


@register("integrated_attributes_star", o.similarity("star") + o.ranking(K) + o.decisions() + o.CLASSES + o.EDGES + o.ATTRIBUTES + " SELECT * FROM attr_")
def _(spark, d):
    return _integrated(spark, d, combine.integrated_attributes).select("rank", "class_id", "name", F.array_join("provenance", ",").alias("provenance"))


def _tables_sql(name: str, k: int) -> str:
    return o.similarity(name) + o.ranking(k) + o.decisions() + o.CLASSES + o.EDGES + o.ATTRIBUTES + """
SELECT c.rank, c.class_id, coalesce((SELECT string_agg(name, ',' ORDER BY encode(name)) FROM attr_ a WHERE a.rank = c.rank AND a.class_id = c.class_id), '') AS columns,
  coalesce((SELECT string_agg(dst || ':' || label, ',' ORDER BY encode(dst || ':' || label)) FROM edge e WHERE e.rank = c.rank AND e.src = c.class_id), '') AS "references"
FROM (SELECT DISTINCT rank, class_id FROM cls) c"""


def _tables(name: str, k: int):
    def run(spark, d):
        """The k best integrated schemas of a pair, by the automatic procedure: a row a table."""
        r = integrate.integrate(checked(spark, d, name), k, levels=sc.LEVELS[name])
        t = combine.schema_tables(r.classes, r.attributes, r.edges)
        return t.select("rank", "class_id", F.array_join("columns", ",").alias("columns"), F.array_join("references", ",").alias("references"))

    return run


for _name, _k in (("star", K), ("nest", 6), ("party", 8), ("text", 6), ("split", 6)):
    register(f"integrated_schema_{_name}", _tables_sql(_name, _k))(_tables(_name, _k))


@register("integrated_ddl_star")
def _(spark, d):
    """DDL and nested types of the three best integrated schemas (rendered on the driver: a schema is metadata)."""
    r = integrate.integrate(checked(spark, d, "star"), 3, levels=sc.LEVELS["star"])
    out = [(rank, *integrate.rendered(r, "star", rank)) for rank in (1, 2, 3)]
    return local_frame(spark, out, "rank int, ddl string, nested string")


@register("session_schemas_party")
def _(spark, d):
    """An interactive session, one schema at a time: two schemas, a correspondence forbidden, two more, one required, one more."""
    s = integrate.Session.over(checked(spark, d, "party"), levels=sc.LEVELS["party"])
    out = [(s.explored, len(s.fixed), *s.next_schema()) for _ in range(2)]
    s.never(0)
    out += [(s.explored, len(s.fixed), *s.next_schema()) for _ in range(2)]
    s.always(1)
    out.append((s.explored, len(s.fixed), *s.next_schema()))
    return local_frame(spark, out, "explored int, constraints int, cost_units long, tables string")


@register("compactness_by_rank", o.measured("star") + o.ranking(K) + o.decisions() + o.CLASSES + o.EDGES + o.ATTRIBUTES + ' SELECT rank, (SELECT count(DISTINCT class_id) FROM cls c WHERE c.rank = a.rank) AS concepts, (SELECT count(*) FROM attr_ x WHERE x.rank = a.rank) AS attributes, (SELECT count(*) FROM edge e WHERE e.rank = a.rank) AS "references" FROM asg a')
def _(spark, d):
    scn = measured(spark, d, "star")
    dec = decided(spark, d, scn=scn)
    c = settled(combine.components(scn.concepts, dec))
    return measures.compactness(c, combine.integrated_attributes(scn, dec, c), combine.integrated_edges(scn, dec, c)).drop("scenario_id")


@register("completeness_star", o.measured("star") + o.ranking(K) + o.decisions() + o.CLASSES + o.EDGES + o.ATTRIBUTES + """,
k_ AS (SELECT rank, unnest(string_split(provenance, ',')) AS attr FROM attr_),
t_ AS (SELECT rank, m.a AS attr FROM k_ JOIN (SELECT 'L.' || la AS a, 'R.' || ra AS b FROM mat UNION ALL SELECT 'R.' || ra, 'L.' || la FROM mat) m ON m.b = k_.attr),
w_ AS (SELECT rank, attr, EXISTS (SELECT 1 FROM k_ WHERE k_.rank = own.rank AND k_.attr = own.attr) AS kept, EXISTS (SELECT 1 FROM t_ WHERE t_.rank = own.rank AND t_.attr = own.attr) AS twin FROM own)
SELECT rank, count(*) AS source_attributes, count(*) FILTER (kept) AS kept, count(*) FILTER (NOT kept AND twin) AS by_match, count(*) FILTER (NOT kept AND NOT twin) AS missing FROM w_ GROUP BY rank""")
def _(spark, d):
    scn = measured(spark, d, "star")
    dec = decided(spark, d, scn=scn)
    c = settled(combine.components(scn.concepts, dec))
    return combine.coverage(scn, dec, settled(combine.integrated_attributes(scn, dec, c))).drop("scenario_id")


def _distinct(name, bits):
    def run(spark, d):
        dec = decided(spark, d, name, 1 << bits, rules="merge_only")
        scn = checked(spark, d, name)
        rank1 = combine.signatures(combine.components(scn.concepts, dec.unionByName(_unused(dec))))
        return combine.distinct_schemas(rank1).agg(F.count("*").alias("schemas"))

    def _unused(dec):
        # the vector without any used bit has no decision row: give it an inert one
        one = dec.limit(1)
        return one.withColumn("rank", F.lit(0)).withColumn("action", F.lit("none"))

    sql = o.similarity(name) + f""", m AS (SELECT unnest(range({1 << bits})) AS rank), dec AS (SELECT rank, left_id, right_id, 'merge' AS action FROM m, corr WHERE (rank >> bit) & 1 = 1 UNION ALL SELECT 0, '-', '-', 'none')""" + o.CLASSES + ", p AS (SELECT rank, string_agg(node || '=' || class_id, ',' ORDER BY node) AS s FROM cls GROUP BY rank) SELECT count(DISTINCT s) AS schemas FROM p"
    register(f"distinct_schemas_{name}", sql)(run)


_distinct("party", 9)
_distinct("text", 7)


@register("threshold_pipeline_star", o.similarity("star") + " SELECT bit, left_id, right_id FROM corr WHERE floor((s_lr + s_rl) / 2) >= 500000000")
def _(spark, d):
    return baselines.threshold_pipeline(corr_of(spark, d, "star")).select("bit", "left_id", "right_id")


_TEMPLATE = [("L", "customer", "party"), ("R", "party", "party"), ("L", "nation", "place"), ("R", "geo", "place"), ("L", "region", "place")]


@register("template_star", f"WITH {o.graph('star')}, t(side, concept, target) AS {o.values(_TEMPLATE)} SELECT coalesce(target, a.concept) AS target, count(DISTINCT attr) AS n_attr, count(DISTINCT a.side || a.concept) AS n_sources, string_agg(DISTINCT attr, ',' ORDER BY attr) AS attributes FROM att a LEFT JOIN t ON t.side = a.side AND t.concept = a.concept GROUP BY 1")
def _(spark, d):
    t = local_frame(spark, [("star", *x) for x in _TEMPLATE], "scenario_id string, schema_id string, concept_id string, target string")
    return baselines.template_integrate(checked(spark, d, "star"), t).drop("scenario_id").withColumn("attributes", F.array_join("attributes", ","))


# --- measures and reports

_STATS = " UNION ALL ".join(f"SELECT * FROM ({o.similarity(n)} SELECT '{n}' AS scenario_id, (SELECT count(*) FROM mat) AS attribute_matches, (SELECT count(*) FROM con) AS concepts, (SELECT count(*) FROM corr) AS bits)" for n in ("star", "party", "split", "text", "nest"))


@register("scenario_stats", _STATS)
def _(spark, d):
    out = None
    for n in ("star", "party", "split", "text", "nest"):
        s = measures.scenario_stats(checked(spark, d, n), corr_of(spark, d, n))
        out = s if out is None else out.unionByName(s)
    return out


@register("ambiguity_bits", o.measured("star") + " SELECT bit, left_id, right_id, abs(2 * s_und - 1000000000) AS margin_units, abs(2 * s_und - 1000000000) <= 100000000 AS hard FROM corr")
def _(spark, d):
    return measures.hard_bits(corr_of(spark, d, "star", measured(spark, d, "star"))).drop("scenario_id")


@register("bit_accuracy_nest", o.measured("nest") + o.ranking(8) + " SELECT rank, round(avg(CASE WHEN used = (right_id = CASE left_id WHEN 'region' THEN 'regions' WHEN 'nation' THEN 'nations' WHEN 'customer' THEN 'customers' WHEN 'orders' THEN 'sales' ELSE 'lines' END) THEN 1 ELSE 0 END), 6) AS accuracy FROM bits JOIN corr USING (bit) GROUP BY rank")
def _(spark, d):
    corr, _, bits = ranked(spark, d, "nest", 8, scn=measured(spark, d, "nest"))
    truth = corr.select("scenario_id", "bit", (F.concat_ws("=", "left_id", "right_id").isin(*[f"{a}={b}" for a, b in sc._TWIN.items()])).alias("used"))
    return measures.bit_accuracy(bits, truth).select("rank", F.round("accuracy", 6).alias("accuracy"))


@register("report_rollup", o.similarity("star") + o.ranking(K) + o.decisions() + " SELECT rank, action, count(*) AS n FROM dec GROUP BY ROLLUP (rank, action)")
def _(spark, d):
    return decided(spark, d).rollup("rank", "action").agg(F.count("*").alias("n"))


@register("report_cube", o.similarity("star") + o.ranking(K) + o.decisions() + " SELECT left_id, action, count(*) AS n FROM dec GROUP BY CUBE (left_id, action)")
def _(spark, d):
    return decided(spark, d).cube("left_id", "action").agg(F.count("*").alias("n"))


@register("ranking_diff_except", f"SELECT * FROM (({o.similarity('star')} {o.ranking(K)} SELECT flipped FROM asg) EXCEPT ALL ({o.similarity('star', None)} {o.ranking(K)} SELECT flipped FROM asg))")
def _(spark, d):
    a, b = (cost.bit_costs(corr_of(spark, d, "star", alpha=x)) for x in (1.0, None))
    return top_rows(a, topk.topk(a, K)).select("flipped").exceptAll(top_rows(b, topk.topk(b, K)).select("flipped"))


@register("schema_space")
def _(spark, d):
    """How many different integrated schemas each pair's correspondences can give: merging alone, and by the tuned threshold."""
    out = []
    for n in ("star", "party", "split", "text", "nest"):
        corr, _, bits = ranked(spark, d, n)
        action = combine.decide(corr, corr.select("scenario_id", F.lit(1).alias("rank"), "bit", F.lit(True).alias("used")), lam.tune_lambda(corr, bits))
        rows = [(r.left_id, r.right_id, r.action) for r in action.collect()]  # a pair's bits: metadata
        out.append((n, len(rows), measures.space_size([(a, b, "merge") for a, b, _ in rows]), measures.space_size(rows)))
    return local_frame(spark, out, "scenario string, bits int, merge_only long, merge_has long")


def _experts(n: str, rows: list, pairs: dict) -> list[tuple]:
    """c and s of simulated experts; the target is the best vector with its hardest bits flipped, or with its surest."""
    order = sorted(rows, key=lambda r: (abs(r[2] - r[1]), r[0]))
    out = []
    for label, flip in (("hardest", order[:1]), ("two hardest", order[:2]), ("out of reach", [r for r in order if r[1] < r[2]][-1:])):
        target = {b: (c1 <= c0) != (b in {r[0] for r in flip}) for b, c0, c1 in rows}
        for strategy in ("constrain", "scan"):
            c, s_ = measures.simulated_expert(rows, target, strategy, 64, lambda v: measures.merged_classes(pairs, v))
            out.append((n, label, strategy, c, s_))
    return out


@register("sim_expert_steps")
def _(spark, d):
    """Constraints added (c) and different schemas seen (s) by experts that add constraints or only go down the first 64
    vectors; the target that lacks a merge of little likeness is out of the scan's reach (s = -1)."""
    out = []
    for n in ("nest", "split", "party", "text"):
        got = cost.bit_costs(corr_of(spark, d, n)).collect()  # a pair's bits: metadata
        out += _experts(n, [(r.bit, r.c0, r.c1) for r in got], {r.bit: (f"L.{r.left_id}", f"R.{r.right_id}") for r in got})
    return local_frame(spark, out, "scenario string, target string, strategy string, c int, s int")


@register("queue_sizes")
def _(spark, d):
    """Candidates queued and solutions scanned by the plain lazy enumerator, and candidates by the one with cursors, at each k."""
    out = []
    for n in ("star", "party", "nest", "text"):
        deltas = [r.delta for r in cost.flip_costs(cost.bit_costs(corr_of(spark, d, n))).orderBy("pos").collect()]
        out += [(n, *row) for row in measures.queue_growth(deltas, (8, 32, 64))]
    return local_frame(spark, out, "scenario string, k int, queued int, longest_scan int")


@register("time_per_schema")
def _(spark, d):
    out = []
    for n in ("star", "party", "split", "nest", "text"):
        deltas = [r.delta for r in cost.flip_costs(cost.bit_costs(corr_of(spark, d, n))).orderBy("pos").collect()]
        out += [(n, k, ms) for k, ms in measures.time_per_schema(deltas)]
    return local_frame(spark, out, "scenario string, k int, ms_per_schema double")


# --- data and drift


@register("materialize_party_union", "SELECT c_custkey AS party_id, c_name AS party_name, c_acctbal AS balance, 'customer' AS origin, c_mktsegment AS segment FROM customer UNION ALL SELECT s_suppkey, s_name, s_acctbal, 'supplier', NULL FROM supplier")
def _(spark, d):
    names = lambda p, k: {f"{p}_{k}": "party_id", f"{p}_name": "party_name", f"{p}_acctbal": "balance"}
    return materialize.union_merge([("customer", read(spark, d, "customer"), names("c", "custkey") | {"c_mktsegment": "segment"}), ("supplier", read(spark, d, "supplier"), names("s", "suppkey"))]).select("party_id", "party_name", "balance", "origin", "segment")


@register("materialize_customer_party_merge", "WITH p AS (SELECT o_custkey AS k, 'customer ' || o_custkey AS party_name, max(o_totalprice) AS largest FROM orders WHERE o_custkey % 2 = 0 GROUP BY 1) SELECT coalesce(c_custkey, k) AS k, coalesce(c_name, party_name) AS c_name, c_acctbal, largest FROM customer FULL JOIN p ON k = c_custkey")
def _(spark, d):
    """Two concepts of the same parties, one known by its orders only: aligned by key, the matched name from the left first."""
    party = read(spark, d, "orders").where("o_custkey % 2 = 0").groupBy(F.col("o_custkey").alias("pk")).agg(F.max("o_totalprice").alias("largest")).withColumns({"party_name": F.concat(F.lit("customer "), F.col("pk").cast("string")), "none": F.lit(None).cast("double")})
    return materialize.key_merge(read(spark, d, "customer"), party, ("c_custkey", "pk"), {"c_name": "party_name", "c_acctbal": "none"}, {"largest": "largest"})


@register("materialize_has_split", "SELECT o_orderstatus, o_orderpriority, count(*) AS orders, count(DISTINCT o_custkey) AS customers, min(o_orderkey) AS first_order FROM orders GROUP BY ALL")
def _(spark, d):
    """Status and priority become rows of their own; orders keep a key to them, and are read back through it."""
    dim, fact = materialize.reference_split(read(spark, d, "orders"), ["o_orderstatus", "o_orderpriority"], ["o_orderkey", "o_custkey"], "state")
    back = fact.join(dim, "state_id")
    return back.groupBy("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("orders"), F.count_distinct("o_custkey").alias("customers"), F.min("o_orderkey").alias("first_order"))


@register("drift_keys_by_day", "SELECT day, event_type, key, count(*) AS n FROM (SELECT CAST(ts AS DATE) AS day, event_type, unnest(json_keys(props)) AS key FROM events) GROUP BY ALL")
def _(spark, d):
    return drift.keys_by_day(read(spark, d, "events"))


@register("drift_session_windows", "WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k")
def _(spark, d):
    return drift.session_counts(read(spark, d, "events"))


@register("nested_star_roundtrip", f"""WITH {o.graph('nest')} SELECT concept AS concept_id, (SELECT string_agg(split_part(attr, '.', 2), ',' ORDER BY split_part(attr, '.', 2)) FROM att a WHERE a.side = 'R' AND a.concept = c.concept) AS attributes,
coalesce((SELECT string_agg(dst, ',' ORDER BY dst) FROM ref r WHERE r.side = 'R' AND r.src = c.concept), '') AS "references" FROM con c WHERE side = 'R'""")
def _(spark, d):
    """The nested schema of a pair written as types and read again: the same concepts, attributes and references."""
    s = checked(spark, d, "nest")
    a = [(r.concept_id, r.attr_id.split(".")[1], "string") for r in s.attributes.where("schema_id = 'R'").orderBy("concept_id", "ordinal").collect()]
    e = [(r.src_id, r.dst_id, r.label) for r in s.edges.where("schema_id = 'R'").collect()]
    nested = ingest.to_nested([r.concept_id for r in s.concepts.where("schema_id = 'R'").collect()], a, e)
    again = ingest.graph_from_struct(spark, "again", {"R": (nested, [])})
    cols = again.attributes.groupBy("concept_id").agg(F.array_join(F.array_sort(F.collect_list(F.substring_index("attr_id", ".", -1))), ",").alias("attributes"))
    refs = again.edges.groupBy(F.col("src_id").alias("concept_id")).agg(F.array_join(F.array_sort(F.collect_list("dst_id")), ",").alias("references"))
    return again.concepts.select("concept_id").join(cols, "concept_id", "left").join(refs, "concept_id", "left").select("concept_id", "attributes", F.coalesce("references", F.lit("")).alias("references"))


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Ranked decisions of the star pair with the left source's row count: rank, left_id, right_id, action, rows."""
    counts = None
    for t in TABLES["star"]:
        c = read(spark, d, t).agg(F.count("*").alias("rows")).select(F.lit(t).alias("left_id"), "rows")
        counts = c if counts is None else counts.unionByName(c)
    return decided(spark, d).join(counts, "left_id").select("rank", "bit", "left_id", "right_id", "action", "rows")


QUERIES["integrate_star"] = flagship
ORACLES["integrate_star"] = o.similarity("star") + o.ranking(K) + o.decisions() + ", n(left_id, rows) AS (" + " UNION ALL ".join(f"SELECT '{t}', count(*) FROM {t}" for t in TABLES["star"]) + ") SELECT rank, bit, left_id, right_id, action, rows FROM dec JOIN n USING (left_id)"
