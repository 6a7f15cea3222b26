"""Declared schema pairs over the given tables, the literal running example, and the synthetic generator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import CORRESPONDENCES, MATCHES, Scenario, declare, local_frame, match_rows

CORE = "region(regionkey,name); nation(nationkey,name)->region; customer(custkey,name,acctbal,mktsegment)->nation; supplier(suppkey,name,acctbal)->nation; part(partkey,name,brand,type,size,retailprice); orders(orderkey,orderstatus,totalprice,orderdate,orderpriority)->customer; lineitem(linenumber,quantity,extendedprice,discount,tax,returnflag,linestatus,shipdate)->orders,part,supplier"
MART = "geo(nationkey,nation_name,region_name); party(custkey,party_name,segment,balance)->geo; vendor(suppkey,vendor_name,balance,nation_name); item(partkey,item_name,brand,size,list_price); sale(orderkey,status,total,odate)->party; sale_line(linenumber,qty,price,shipdate,brand)->sale,item,vendor"
STAR_PAIRS = "region.name=geo.region_name; nation.nationkey=geo.nationkey; nation.name=geo.nation_name; nation.name=vendor.nation_name; customer.custkey=party.custkey; customer.name=party.party_name; customer.acctbal=party.balance; customer.mktsegment=party.segment; supplier.suppkey=vendor.suppkey; supplier.name=vendor.vendor_name; supplier.acctbal=vendor.balance; part.partkey=item.partkey; part.name=item.item_name; part.brand=item.brand; part.brand=sale_line.brand; part.size=item.size; part.retailprice=item.list_price; orders.orderkey=sale.orderkey; orders.orderstatus=sale.status; orders.totalprice=sale.total; orders.orderdate=sale.odate; lineitem.linenumber=sale_line.linenumber; lineitem.quantity=sale_line.qty; lineitem.extendedprice=sale_line.price; lineitem.shipdate=sale_line.shipdate"
FLAT = "region(regionkey,name); nation(nationkey,name)->region; customer(custkey,name,acctbal,mktsegment)->nation; orders(orderkey,orderstatus,totalprice,orderdate,orderpriority)->customer; lineitem(linenumber,quantity,extendedprice,discount,tax,returnflag,linestatus,shipdate)->orders"
NESTED = FLAT.replace("lineitem(", "lines(").replace("orders(", "sales(").replace("customer(", "customers(").replace("nation(", "nations(").replace("region(", "regions(").replace("->region", "->regions").replace("->nation", "->nations").replace("->customer", "->customers").replace("->orders", "->sales")
_TWIN = {"region": "regions", "nation": "nations", "customer": "customers", "orders": "sales", "lineitem": "lines"}


def _nest_pairs() -> str:
    from .model import parse_schema

    return "; ".join(f"{c}.{a}={_TWIN[c]}.{a}" for c, attrs, _ in parse_schema(FLAT) for a in attrs)


#: name -> (left schema, right schema, matches)
DECLARED = {
    "star": (CORE, MART, STAR_PAIRS),
    "party": (
        "nation(nationkey,name); customer(custkey,name,acctbal,mktsegment)->nation; supplier(suppkey,name,acctbal)->nation",
        "place(place_id,place_name); party(party_id,party_name)->place; account(balance,segment)->party",
        "nation.nationkey=place.place_id; nation.name=place.place_name; customer.custkey=party.party_id; customer.name=party.party_name; supplier.suppkey=party.party_id; supplier.name=party.party_name; customer.acctbal=account.balance; supplier.acctbal=account.balance; customer.mktsegment=account.segment",
    ),
    "split": (
        "part(partkey,name,brand,type,size,retailprice)",
        "part_core(partkey,part_name,size); part_class(partkey,brand_name,type_name)->part_core; part_price(partkey,price)->part_core",
        "part.partkey=part_core.partkey; part.partkey=part_class.partkey; part.partkey=part_price.partkey; part.name=part_core.part_name; part.size=part_core.size; part.brand=part_class.brand_name; part.type=part_class.type_name; part.retailprice=part_price.price",
    ),
    "text": (
        "documents(doc_id,text,lang,source,n_chars); labels(quality,toxic)->documents; benchmark(item_id,text)",
        "pages(page_id,url,html,page_lang); conversations(conv_id); turns(turn,role,text)->conversations",
        "documents.text=turns.text; benchmark.text=turns.text; documents.doc_id=pages.page_id; documents.text=pages.html; documents.lang=pages.page_lang; documents.source=pages.url; benchmark.text=pages.html; benchmark.item_id=conversations.conv_id",
    ),
    "nest": (FLAT, NESTED, _nest_pairs()),
    "cycle": ("employee(ename,salary)->department; department(dname)->employee", "worker(wname,pay)->unit; unit(uname)->worker", "employee.ename=worker.wname; employee.salary=worker.pay; department.dname=unit.uname"),
}
#: Of each right concept of a measured pair, the rows of the left concept's table that it holds.
HELD = {
    "star": {"geo": "true", "party": "c_acctbal >= 0", "vendor": "s_acctbal >= 0", "item": "p_size <= 40", "sale": "o_orderstatus = 'F'", "sale_line": "l_linestatus = 'F'"},
    "nest": {"regions": "true", "nations": "true", "customers": "c_acctbal >= 0", "sales": "o_orderstatus = 'F'", "lines": "l_linestatus = 'F'"},
}
#: Right attributes whose rows are those of a table that refers to the left attribute's: (that table, its condition, its key, the key met).
THROUGH = {"geo.region_name": ("nation", "true", "n_regionkey", "r_regionkey"), "vendor.nation_name": ("supplier", "s_acctbal >= 0", "s_nationkey", "n_nationkey"), "sale_line.brand": ("lineitem", "l_linestatus = 'F'", "l_partkey", "p_partkey")}
PREFIX = {"region": "r", "nation": "n", "customer": "c", "supplier": "s", "part": "p", "orders": "o", "lineitem": "l"}
#: Levels of has-edges that each declared pair needs (the longest walk; a cap where walks cycle).
LEVELS = {"star": 4, "party": 2, "split": 1, "text": 1, "nest": 4, "cycle": 10}
#: The running example's directed similarities, in thousandths.
EXAMPLE = (
    ("dependent", "member", 733, 1000), ("family", "group", 667, 1000), ("income", "benefit", 639, 687), ("householder", "member", 611, 1000),
    ("family", "addr_history", 833, 344), ("dependent", "benefit", 333, 500), ("householder", "benefit", 278, 500), ("income_src", "benefit", 333, 250),
)


def scenario(spark: SparkSession, name: str) -> Scenario:
    left, right, pairs = DECLARED[name]
    return declare(spark, name, {"L": left, "R": right}, pairs)


def column(attr: str) -> tuple[str, str]:
    """Table and column of a left attribute."""
    table, name = attr.split(".")
    return table, f"{PREFIX[table]}_{name}"


def measured(spark: SparkSession, name: str, tables: dict[str, DataFrame]) -> Scenario:
    """A declared pair whose matches weigh what the tables hold: the share of an attribute's distinct values that the other has.

    Every row of a table is read once for all matches of its columns; values are made distinct by match and counted by whether
    the left side, the right side or both hold them.
    """
    scn = scenario(spark, name)
    every: dict[str, list] = {}
    seen = None

    def value(k: int, col: str, left, right):
        v = F.col(col)
        v = F.when(v == 0, F.lit(0.0)).otherwise(v) if kinds[col] in ("double", "float") else v  # one zero
        h = F.when(v.isNotNull(), F.struct(F.xxhash64(v).alias("h"), F.xxhash64(v, F.lit(1)).alias("g")))
        return F.struct(F.lit(k).alias("k"), h.alias("v"), left.alias("a"), right.alias("b"))

    def add(df: DataFrame) -> None:
        nonlocal seen
        part = df.where("v is not null").groupBy("k", "v").agg(F.max("a").alias("a"), F.max("b").alias("b"))
        seen = part if seen is None else seen.unionByName(part)

    pairs = [(r[2], r[4]) for r in match_rows(name, DECLARED[name][2])]
    kinds = dict(f for t in tables.values() for f in t.dtypes)
    for k, (la, ra) in enumerate(pairs):
        table, col = column(la)
        if ra in THROUGH:
            by, where, key, met = THROUGH[ra]
            there = tables[by].where(where).select(F.col(key).alias(met)).distinct()
            add(tables[table].join(there, met, "left_semi").select(F.explode(F.array(value(k, col, F.lit(0), F.lit(1)))).alias("x")).select("x.*"))
            holds = F.lit(0)
        else:
            holds = F.when(F.expr(HELD[name][ra.split(".")[0]]), 1).otherwise(0)
        every.setdefault(table, []).append(value(k, col, F.lit(1), holds))
    for table, values in every.items():
        add(tables[table].select(F.explode(F.array(*values)).alias("x")).select("x.*"))
    one = seen.groupBy("k", "v").agg(F.max("a").alias("a"), F.max("b").alias("b"))
    n = {r.k: r for r in one.groupBy("k").agg(F.sum(F.col("a") * F.col("b")).alias("both"), F.sum("a").alias("left"), F.sum("b").alias("right")).collect()}  # a row a match: metadata
    share = lambda k, side: n[k]["both"] / n[k][side] if k in n and n[k][side] else 0.0
    rows = [(name, "L", la, "R", ra, share(k, "left"), share(k, "right"), "values") for k, (la, ra) in enumerate(pairs) if share(k, "left")]  # else nothing is shared
    return Scenario(scn.concepts, scn.attributes, scn.edges, local_frame(spark, rows, MATCHES))


def example(spark: SparkSession, x3: int = 611) -> DataFrame:
    """The running example as a correspondence table; its fourth similarity is given with two values."""
    rows = [("example", k, a, b, (x3 if k == 3 else s) * 1_000_000, t * 1_000_000, min(x3 if k == 3 else s, t) * 1_000_000) for k, (a, b, s, t) in enumerate(EXAMPLE)]
    return local_frame(spark, rows, CORRESPONDENCES)


def _draw(i):
    step = lambda x: F.pmod(x * 1103515245 + 12345, F.lit(2147483648))
    return (F.floor(step(step(i)) / 65536) % 1001).cast("long")


def synthetic(spark: SparkSession, scenarios: int = 100, schemas: int | None = None) -> DataFrame:
    """Correspondences of random scenarios: 2 to 10 schemas of 3 to 20 concepts, uniform similarities of all cross-schema pairs."""
    base = spark.range(scenarios).withColumn("s", F.col("id") * 1000003)
    base = base.withColumn("m", F.lit(schemas).cast("long") if schemas else F.lit(2) + _draw(F.col("s")) % 9)
    sides = base.select("id", "s", F.explode(F.sequence(F.lit(1), F.col("m"))).alias("p")).withColumn("c", F.lit(3) + _draw(F.col("s") + F.col("p")) % 18)
    concepts = sides.select("id", "s", "p", F.explode(F.sequence(F.lit(1), F.col("c"))).alias("q"))
    a = concepts.select("id", "s", F.col("p").alias("p1"), F.col("q").alias("q1"))
    b = concepts.select("id", F.col("p").alias("p2"), F.col("q").alias("q2"))
    pairs = a.join(b, "id").where("p1 < p2")
    item = ((F.col("p1") * 100 + F.col("q1")) * 100 + F.col("p2")) * 100 + F.col("q2")
    pairs = pairs.withColumn("v", _draw(F.col("s") + item * 2)).withColumn("w", _draw(F.col("s") + item * 2 + 1)).where("v > 0 or w > 0")
    name = lambda p, q: F.concat(F.lit("s"), F.lpad(F.col(p).cast("string"), 2, "0"), F.lit("c"), F.lpad(F.col(q).cast("string"), 2, "0"))
    from pyspark.sql import Window

    order = Window.partitionBy("id").orderBy("p1", "q1", "p2", "q2")
    return pairs.select(
        F.lpad(F.col("id").cast("string"), 6, "0").alias("scenario_id"), (F.row_number().over(order) - 1).cast("int").alias("bit"), name("p1", "q1").alias("left_id"), name("p2", "q2").alias("right_id"),
        (F.col("v") * 1_000_000).alias("s_lr"), (F.col("w") * 1_000_000).alias("s_rl"), (F.least("v", "w") * 1_000_000).alias("s_und"))
