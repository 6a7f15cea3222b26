"""Schemas in, schemas out: StructTypes and declared keys to concept graphs, and back."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DataType, MapType, StringType, StructField, StructType

from ..model import ATTRIBUTES, EDGES, MATCHES, Scenario, counted, local_frame, settled


def _element(t: DataType) -> StructType | None:
    """The record of a nested set, if the type is one; maps are sets of key and value."""
    if isinstance(t, ArrayType) and isinstance(t.elementType, StructType):
        return t.elementType
    if isinstance(t, MapType):
        value = t.valueType.fields if isinstance(t.valueType, StructType) else [StructField("value", t.valueType)]
        return StructType([StructField("key", t.keyType), *value])
    return None


def walk_struct(sid: str, schema_id: str, tables: dict[str, StructType], fks: list[tuple[str, list[str], str]] = ()) -> tuple[list, list]:
    """Attribute and edge rows: a concept a set, an edge from a nested set to the one around it and for each foreign key.

    fks: (table, key columns, referred table); key columns become edges and are no attributes. Plain structs are flattened
    with dotted names; a nested set's concept has the path of fields as its name where the field alone is taken.
    """
    attributes, edges, taken = [], [], set(tables)
    keys = {(t, c): ref for t, cols, ref in fks for c in cols}

    def visit(concept: str, record: StructType, ordinal: list[int], path: str = "") -> None:
        for f in record.fields:
            name = f"{path}{f.name}"
            nested = _element(f.dataType)
            if nested is not None:
                child = f.name if f.name not in taken else f"{concept}_{f.name}"
                taken.add(child)
                edges.append((sid, schema_id, child, concept, "nesting", "nesting"))
                visit(child, nested, [0])
            elif isinstance(f.dataType, StructType):
                visit(concept, f.dataType, ordinal, f"{name}_")
            elif (concept, name) not in keys:
                attributes.append((sid, schema_id, concept, f"{concept}.{name}", f.dataType.simpleString(), ordinal[0]))
                ordinal[0] += 1

    for t, record in tables.items():
        visit(t, record, [0])
    edges += [(sid, schema_id, t, ref, "_".join(cols), "fk") for t, cols, ref in fks]
    return attributes, edges


def graph_from_struct(spark: SparkSession, sid: str, schemas: dict[str, tuple[dict[str, StructType], list]], matches: list[tuple[str, str]] = ()) -> Scenario:
    """A scenario from StructTypes: schema id -> (table -> StructType, foreign keys). matches: pairs `schema.concept.attr`."""
    attributes, edges = [], []
    for schema_id, (tables, fks) in schemas.items():
        a, e = walk_struct(sid, schema_id, tables, fks)
        attributes += a
        edges += e
    split = lambda x: x.split(".", 1)
    pairs = [(sid, *split(a), *split(b), 1.0, 1.0, "declared") for a, b in matches]
    att, edg = local_frame(spark, attributes, ATTRIBUTES), local_frame(spark, edges, EDGES)
    return Scenario(counted(att, edg), att, edg, local_frame(spark, pairs, MATCHES))


def graph_from_json(df: DataFrame, json_col: str, by: list[str]) -> DataFrame:
    """Keys that records of each group have, with how many: schema variants of records that vary (by..., key, n)."""
    keys = F.explode_outer(F.json_object_keys(json_col))
    return df.select(*by, keys.alias("key")).groupBy(*by, "key").agg(F.count("*").alias("n"))


def validate(scn: Scenario) -> DataFrame:
    """issue, scenario_id, schema_id, name: dangling references, concepts named twice, concepts on reference cycles."""
    c = scn.concepts.select("scenario_id", "schema_id", "concept_id")
    key = ["scenario_id", "schema_id", "concept_id"]
    dangling = scn.edges.select("scenario_id", "schema_id", F.col("dst_id").alias("concept_id")).distinct().join(c, key, "left_anti").select(F.lit("dangling").alias("issue"), *key)
    twice = c.groupBy(*key).count().where("count > 1").select(F.lit("duplicate").alias("issue"), *key)
    hop = scn.edges.select("scenario_id", "schema_id", F.col("src_id").alias("a"), F.col("dst_id").alias("b")).distinct()
    reach, have = settled(hop), -1
    while (many := reach.count()) > have:  # squares: paths twice as long each round, until none is new
        have = many
        longer = reach.join(reach.select("scenario_id", "schema_id", F.col("a").alias("b"), F.col("b").alias("c")), ["scenario_id", "schema_id", "b"]).select("scenario_id", "schema_id", "a", F.col("c").alias("b"))
        reach = settled(reach.unionByName(longer).distinct())
    cyclic = reach.where("a = b").select(F.lit("cycle").alias("issue"), "scenario_id", "schema_id", F.col("a").alias("concept_id"))
    return dangling.unionByName(twice).unionByName(cyclic).withColumnRenamed("concept_id", "name")


def to_relational(concepts: list[str], attributes: list[tuple[str, str, str]], edges: list[tuple[str, str, str]]) -> str:
    """DDL: a table a concept with a surrogate key, a key column for each reference. attributes: (concept, name, type)."""
    out = []
    for c in concepts:
        cols = [f"  {c}_id BIGINT PRIMARY KEY"] + [f"  {n} {t.upper()}" for x, n, t in attributes if x == c]
        cols += [f"  {label}_{dst}_id BIGINT REFERENCES {dst}({dst}_id)" for src, dst, label in edges if src == c]
        out.append(f"CREATE TABLE {c} (\n" + ",\n".join(cols) + "\n);")
    return "\n".join(out)


def to_nested(concepts: list[str], attributes: list[tuple[str, str, str]], edges: list[tuple[str, str, str]]) -> dict[str, StructType]:
    """StructTypes of the top-level sets: a concept with one reference nests under its target, others stand on top with keys.

    Concepts on cycles stand on top.
    """
    out_edges = {c: [(d, l) for s, d, l in edges if s == c] for c in concepts}
    under = {c: e[0][0] for c, e in out_edges.items() if len(e) == 1 and e[0][0] != c}

    def on_cycle(c: str) -> bool:
        seen = set()
        while c in under and c not in seen:
            seen.add(c)
            c = under[c]
        return c in seen

    for c in [c for c in under if on_cycle(c)]:
        del under[c]

    def struct(c: str) -> StructType:
        fields = [StructField(n, StructType.fromDDL(f"x {t}")[0].dataType) for x, n, t in attributes if x == c]
        if c not in under:
            fields += [StructField(f"{label}_{dst}_id", StringType()) for dst, label in out_edges[c]]
        fields += [StructField(k, ArrayType(struct(k))) for k in concepts if under.get(k) == c]
        return StructType(fields)

    return {c: struct(c) for c in concepts if c not in under}
