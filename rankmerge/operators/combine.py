"""From ranked bit vectors to integrated concept graphs, all ranks in one job.

Order of the steps: merges first, then references. A reference decision inside one class is void. Edges are redirected to
classes, equal ones (source, target, label) are kept once. Attributes of a class collapse along matches; a class that
refers to another by decision loses the attributes that the other has, once (the lower bit wins where two oppose).
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import Scenario

SIDE = ("left_schema", "right_schema")


def decide(corr: DataFrame, bits: DataFrame, lam: DataFrame, rules: str = "merge_has") -> DataFrame:
    """scenario_id, rank, bit, left_id, right_id, action, status of the used bits.

    Actions: merge, left_has_right, right_has_left, none. rules: merge_has, merge_only, has_only, union.
    """
    used = bits.where("used").join(corr, ["scenario_id", "bit"]).join(lam, "scenario_id", "left")
    lr, rl = F.col("s_lr") >= F.col("lambda_units"), F.col("s_rl") >= F.col("lambda_units")
    action = {
        "merge_has": F.when(lr & rl, "merge").when(lr, "right_has_left").when(rl, "left_has_right").otherwise("none"),
        "merge_only": F.lit("merge"),
        "has_only": F.when(F.col("s_lr") >= F.col("s_rl"), "right_has_left").otherwise("left_has_right"),
        "union": F.lit("none"),
    }[rules]
    out = used.withColumn("action", action)
    status = F.when((F.col("action") == "none") & F.lit(rules == "merge_has"), "unsatisfied").otherwise("applied")
    return out.withColumn("status", status).select("scenario_id", "rank", "bit", *[c for c in SIDE if c in corr.columns], "left_id", "right_id", "action", "status")


def _sides(decisions: DataFrame) -> DataFrame:
    if "left_schema" in decisions.columns:
        return decisions
    return decisions.withColumn("left_schema", F.lit("L")).withColumn("right_schema", F.lit("R"))


def components(concepts: DataFrame, decisions: DataFrame) -> DataFrame:
    """scenario_id, rank, schema_id, concept_id, class_id: merge classes (transitive), named by their least member.

    A class map is solved for one (scenario, rank) at a time, whose merges are bounded by its bits.
    """
    d = _sides(decisions)
    ranks = d.select("scenario_id", "rank").distinct()
    every = concepts.select("scenario_id", "schema_id", "concept_id", F.concat_ws(".", "schema_id", "concept_id").alias("node")).join(ranks, "scenario_id")
    links = d.where("action = 'merge'").select("scenario_id", "rank", F.concat_ws(".", "left_schema", "left_id").alias("a"), F.concat_ws(".", "right_schema", "right_id").alias("b"))
    found = closure(links)
    return every.join(found, ["scenario_id", "rank", "node"], "left").select("scenario_id", "rank", "schema_id", "concept_id", F.coalesce("class_id", "node").alias("class_id"))


def closure(links: DataFrame) -> DataFrame:
    """scenario_id, rank, node, class_id (the least node that links a, b reach, however many steps away) of every linked node."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        up: dict[str, str] = {}

        def find(x: str) -> str:
            while up.setdefault(x, x) != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        for a, b in zip(pdf["a"], pdf["b"], strict=True):
            x, y = sorted((find(a), find(b)))
            up[y] = x
        nodes = list(up)
        return pd.DataFrame({"scenario_id": pdf["scenario_id"].iloc[0], "rank": pdf["rank"].iloc[0], "node": nodes, "class_id": [find(x) for x in nodes]})

    return links.groupBy("scenario_id", "rank").applyInPandas(solve, "scenario_id string, rank int, node string, class_id string")


def _references(decisions: DataFrame, classes: DataFrame) -> DataFrame:
    """New references between classes: scenario_id, rank, bit, src, dst; void inside a class."""
    d = _sides(decisions).where("action in ('left_has_right', 'right_has_left')")
    l = classes.select("scenario_id", "rank", F.col("schema_id").alias("left_schema"), F.col("concept_id").alias("left_id"), F.col("class_id").alias("lc"))
    r = classes.select("scenario_id", "rank", F.col("schema_id").alias("right_schema"), F.col("concept_id").alias("right_id"), F.col("class_id").alias("rc"))
    j = d.join(l, ["scenario_id", "rank", "left_schema", "left_id"]).join(r, ["scenario_id", "rank", "right_schema", "right_id"]).where("lc <> rc")
    forward = F.col("action") == "left_has_right"
    return j.select("scenario_id", "rank", "bit", F.when(forward, F.col("lc")).otherwise(F.col("rc")).alias("src"), F.when(forward, F.col("rc")).otherwise(F.col("lc")).alias("dst"))


def integrated_edges(scn: Scenario, decisions: DataFrame, classes: DataFrame) -> DataFrame:
    """scenario_id, rank, src, dst, label, origin."""
    c = classes.select("scenario_id", "rank", "schema_id", "concept_id", "class_id")
    old = scn.edges.join(c.withColumnsRenamed({"concept_id": "src_id", "class_id": "src"}), ["scenario_id", "schema_id", "src_id"]).join(c.withColumnsRenamed({"concept_id": "dst_id", "class_id": "dst"}), ["scenario_id", "rank", "schema_id", "dst_id"])
    kept = old.select("scenario_id", "rank", "src", "dst", "label", F.lit("source").alias("origin"))
    new = _references(decisions, classes).select("scenario_id", "rank", "src", "dst", F.lit("integrated").alias("label"), F.lit("integrated").alias("origin"))
    return kept.unionByName(new).distinct()


def integrated_attributes(scn: Scenario, decisions: DataFrame, classes: DataFrame) -> DataFrame:
    """scenario_id, rank, class_id, name, provenance (source attributes), dropped ones left out.

    Inside a class matched attributes collapse (transitively along matches inside it) to the least name.
    """
    own = scn.attributes.join(classes, ["scenario_id", "schema_id", "concept_id"]).select("scenario_id", "rank", "class_id", F.concat_ws(".", "schema_id", "attr_id").alias("attr"), F.element_at(F.split("attr_id", r"\."), -1).alias("name"))
    pair = scn.matches.where("w_lr > 0 or w_rl > 0").select("scenario_id", F.concat_ws(".", "left_schema", "left_attr").alias("a"), F.concat_ws(".", "right_schema", "right_attr").alias("b"))
    at = lambda c, k: own.select("scenario_id", "rank", F.col("class_id").alias(k), F.col("attr").alias(c))
    met = pair.join(at("a", "ka"), ["scenario_id", "a"]).join(at("b", "kb"), ["scenario_id", "rank", "b"])
    # collapse inside classes: attribute groups are again components, of matches
    inside = met.where("ka = kb").select("scenario_id", "rank", "a", "b")
    refs = _references(decisions, classes)
    both = met.unionByName(met.select("scenario_id", "rank", F.col("b").alias("a"), F.col("a").alias("b"), F.col("kb").alias("ka"), F.col("ka").alias("kb")))
    lowest = Window.partitionBy("scenario_id", "rank", F.least("src", "dst"), F.greatest("src", "dst")).orderBy("bit")
    first = refs.withColumn("n", F.min(F.struct("bit", "src")).over(lowest)["src"]).where("src = n").select("scenario_id", "rank", F.col("src").alias("ka"), F.col("dst").alias("kb")).distinct()
    dropped = both.join(first, ["scenario_id", "rank", "ka", "kb"], "left_semi").select("scenario_id", "rank", F.col("a").alias("attr")).distinct()
    group = closure(inside).select("scenario_id", "rank", F.col("node").alias("attr"), F.col("class_id").alias("g"))
    label = own.join(group, ["scenario_id", "rank", "attr"], "left").select("scenario_id", "rank", "class_id", "attr", "name", F.coalesce("g", "attr").alias("group"))
    left = label.join(dropped, ["scenario_id", "rank", "attr"], "left_anti")
    return left.groupBy("scenario_id", "rank", "class_id", "group").agg(F.min("name").alias("name"), F.array_sort(F.collect_set("attr")).alias("provenance")).drop("group")


def check_integration(scn: Scenario, decisions: DataFrame, classes: DataFrame, attributes: DataFrame) -> DataFrame:
    """Source attributes that an integrated schema represents neither itself nor by a matched one: none, if all is well."""
    have = attributes.select("scenario_id", "rank", F.explode("provenance").alias("attr"))
    every = scn.attributes.select("scenario_id", F.concat_ws(".", "schema_id", "attr_id").alias("attr")).join(decisions.select("scenario_id", "rank").distinct(), "scenario_id")
    m = scn.matches.select("scenario_id", F.concat_ws(".", "left_schema", "left_attr").alias("a"), F.concat_ws(".", "right_schema", "right_attr").alias("b"))
    twin = m.unionByName(m.select("scenario_id", F.col("b").alias("a"), F.col("a").alias("b")))
    by_twin = have.join(twin.withColumnRenamed("b", "attr"), ["scenario_id", "attr"]).select("scenario_id", "rank", F.col("a").alias("attr"))
    return every.join(have.unionByName(by_twin), ["scenario_id", "rank", "attr"], "left_anti")


def coverage(scn: Scenario, decisions: DataFrame, attributes: DataFrame) -> DataFrame:
    """scenario_id, rank, source_attributes, kept (in some provenance), by_match (dropped, a matched one is kept), missing."""
    key = ["scenario_id", "rank"]
    every = scn.attributes.select("scenario_id", F.concat_ws(".", "schema_id", "attr_id").alias("attr")).join(decisions.select(*key).distinct(), "scenario_id")
    have = attributes.select(*key, F.explode("provenance").alias("attr")).distinct().withColumn("kept", F.lit(True))
    gone = check_integration(scn, decisions, None, attributes).withColumn("missing", F.lit(True))
    told = every.join(have, [*key, "attr"], "left").join(gone, [*key, "attr"], "left")
    kept, missing = F.count_if(F.coalesce("kept", F.lit(False))), F.count_if(F.coalesce("missing", F.lit(False)))
    return told.groupBy(*key).agg(F.count("*").alias("source_attributes"), kept.alias("kept"), (F.count("*") - kept - missing).alias("by_match"), missing.alias("missing"))


def schema_tables(classes: DataFrame, attributes: DataFrame, edges: DataFrame) -> DataFrame:
    """scenario_id, rank, class_id, columns, references: the integrated schema itself, a row a table. Equal names stay apart by provenance."""
    key = ["scenario_id", "rank", "class_id"]
    cols = attributes.groupBy(*key).agg(F.array_sort(F.collect_list("name")).alias("columns"))
    refs = edges.groupBy("scenario_id", "rank", F.col("src").alias("class_id")).agg(F.array_sort(F.collect_list(F.concat_ws(":", "dst", "label"))).alias("references"))
    none = F.array().cast("array<string>")
    return classes.select(*key).distinct().join(cols, key, "left").join(refs, key, "left").select(*key, F.coalesce("columns", none).alias("columns"), F.coalesce("references", none).alias("references"))


def signatures(classes: DataFrame, edges: DataFrame | None = None) -> DataFrame:
    """scenario_id, rank, signature: equal for vectors with equal partitions (and, if given, equal edges)."""
    parts = classes.groupBy("scenario_id", "rank", "class_id").agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws(".", "schema_id", "concept_id"))), ",").alias("p"))
    sig = parts.groupBy("scenario_id", "rank").agg(F.array_join(F.array_sort(F.collect_list("p")), "|").alias("signature"))
    if edges is None:
        return sig
    e = edges.groupBy("scenario_id", "rank").agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws(">", "src", "label", "dst"))), "|").alias("e"))
    return sig.join(e, ["scenario_id", "rank"], "left").select("scenario_id", "rank", F.concat_ws("#", "signature", F.coalesce("e", F.lit(""))).alias("signature"))


def distinct_schemas(sig: DataFrame) -> DataFrame:
    """The first rank of every different integrated schema."""
    return sig.groupBy("scenario_id", "signature").agg(F.min("rank").alias("rank"), F.count("*").alias("vectors"))
