"""Metadata of a scenario: concept graphs of two or more schemas and their attribute matches, as narrow tables."""

from __future__ import annotations

import re
import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UNIT = 1_000_000_000
#: Rows of metadata up to which a result is held as literal rows of the next plan.
SETTLED_ROWS = 20_000
ATTRIBUTES = "scenario_id string, schema_id string, concept_id string, attr_id string, data_type string, ordinal int"
EDGES = "scenario_id string, schema_id string, src_id string, dst_id string, label string, origin string"
MATCHES = "scenario_id string, left_schema string, left_attr string, right_schema string, right_attr string, w_lr double, w_rl double, matcher string"
CONCEPTS = "scenario_id string, schema_id string, concept_id string, n_attr int, n_has int"
CORRESPONDENCES = "scenario_id string, bit int, left_id string, right_id string, s_lr long, s_rl long, s_und long"


def local_frame(spark: SparkSession, rows: list, ddl: str) -> DataFrame:
    """Literal rows whose size the planner knows, so that joins with them broadcast by its own size check."""
    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = spark.createDataFrame([], ddl).schema if isinstance(ddl, str) else ddl
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(schema)
    kinds = to_arrow_schema(schema)
    table = pa.table([pa.array(list(c), k.type) for c, k in zip(columns, kinds, strict=True)], schema=kinds)
    return spark.createDataFrame(table, schema)


def settled(df: DataFrame, most: int = SETTLED_ROWS) -> DataFrame:
    """Ends the lineage of a metadata table: literal rows if there are at most `most`, else a written table.

    The written table goes to spark.checkpoint.dir, which all executors share.
    """
    rows = df.limit(most + 1).collect()
    if len(rows) <= most:
        return local_frame(df.sparkSession, rows, df.schema)
    return written(df, "metadata", must=False)


def written(df: DataFrame, name: str, must: bool = True) -> DataFrame:
    """The rows as a table in spark.checkpoint.dir; a local session without one gets a temporary folder; on a
    cluster that is an error, or the plan stays as it is."""
    spark = df.sparkSession
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            if must:
                raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
            return df
        folder = tempfile.mkdtemp(prefix="rankmerge-")
        spark.sparkContext.setCheckpointDir(folder)
    path = f"{folder}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@dataclass
class Scenario:
    concepts: DataFrame
    attributes: DataFrame
    edges: DataFrame
    matches: DataFrame

    @property
    def spark(self) -> SparkSession:
        return self.attributes.sparkSession

    def union(self, other: Scenario) -> Scenario:
        return Scenario(*(getattr(self, f).unionByName(getattr(other, f)) for f in ("concepts", "attributes", "edges", "matches")))


def parse_schema(text: str) -> list[tuple[str, list[str], list[tuple[str, str]]]]:
    """`name(attr,...)->target:label,target` separated by semicolons: concepts with attributes and labelled references."""
    out = []
    for part in filter(None, (x.strip() for x in text.split(";"))):
        m = re.fullmatch(r"(\w+)\(([\w,\s]*)\)(?:->([\w,:\s]+))?", part)
        if not m:
            raise ValueError(f"not a concept: {part}")
        attrs = [a.strip() for a in m[2].split(",") if a.strip()]
        refs = [tuple((r.strip().split(":") + ["ref"])[:2]) for r in (m[3] or "").split(",") if r.strip()]
        out.append((m[1], attrs, refs))
    return out


def rows_of(sid: str, schemas: dict[str, str]) -> tuple[list, list, list]:
    concepts, attributes, edges = [], [], []
    for schema, text in schemas.items():
        for name, attrs, refs in parse_schema(text):
            concepts.append((sid, schema, name, len(attrs), len(refs)))
            attributes += [(sid, schema, name, f"{name}.{a}", "string", k) for k, a in enumerate(attrs)]
            edges += [(sid, schema, name, dst, label, "declared") for dst, label in refs]
    return concepts, attributes, edges


def match_rows(sid: str, pairs: str, left: str = "L", right: str = "R", weight: float = 1.0) -> list:
    return [(sid, left, *(x.strip() for x in (p.split("=")[0], )), right, p.split("=")[1].strip(), weight, weight, "declared") for p in pairs.split(";") if p.strip()]


def declare(spark: SparkSession, sid: str, schemas: dict[str, str], pairs: str) -> Scenario:
    """A scenario from declared schemas L and R and declared 0/1 matches `a.x=b.y; ...`."""
    concepts, attributes, edges = rows_of(sid, schemas)
    return Scenario(local_frame(spark, concepts, CONCEPTS), local_frame(spark, attributes, ATTRIBUTES), local_frame(spark, edges, EDGES), local_frame(spark, match_rows(sid, pairs), MATCHES))


def counted(attributes: DataFrame, edges: DataFrame) -> DataFrame:
    """Concepts from their attributes and references, with both counted."""
    key = ["scenario_id", "schema_id"]
    a = attributes.groupBy(*key, "concept_id").agg(F.count("*").alias("n_attr"), F.lit(0).cast("long").alias("n_has"))
    e = edges.groupBy(*key, F.col("src_id").alias("concept_id")).agg(F.lit(0).cast("long").alias("n_attr"), F.count("*").alias("n_has"))
    d = edges.select(*key, F.col("dst_id").alias("concept_id"), F.lit(0).cast("long").alias("n_attr"), F.lit(0).cast("long").alias("n_has"))
    return a.unionByName(e).unionByName(d).groupBy(*key, "concept_id").agg(F.sum("n_attr").cast("int").alias("n_attr"), F.sum("n_has").cast("int").alias("n_has"))
