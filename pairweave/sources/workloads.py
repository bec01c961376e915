"""The experiments' workloads on the given tables. Each gives (R, S, predicate, R id, S id)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.predicate import both_ways
from .catalog import load
from .datagen import draw_sql, ten_tops

Workload = tuple[DataFrame, DataFrame, str, object, object]
#: The market segments in alphabetical order.
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
LINE = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def lineitem_with_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem has no key; all its columns together are one."""
    t = load(spark, sf_dir, "lineitem")
    return t.withColumn("lid", F.sha2(F.concat_ws("|", *[F.col(c).cast("string") for c in LINE]), 256))


def docs(spark: SparkSession, sf_dir: str, length: bool = False) -> Workload:
    """Bad and good documents of one language and source, the good one longer if asked."""
    t = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(load(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id")
    on = both_ways(["lang", "source"]) + (" AND r.n_chars < s.n_chars" if length else "")
    return t.filter("quality = 0"), t.filter("quality = 1"), on, "doc_id", "doc_id"


def orders(spark: SparkSession, sf_dir: str) -> Workload:
    """Open and filled orders of one customer and priority."""
    t = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus")
    return t.filter("o_orderstatus = 'O'"), t.filter("o_orderstatus = 'F'"), both_ways(["o_custkey", "o_orderpriority"]), "o_orderkey", "o_orderkey"


def lineitem_keys(spark: SparkSession, sf_dir: str, keys: tuple[str, str] = ("l_partkey", "l_suppkey")) -> Workload:
    """Odd and even lines with two equal columns; the pairs of columns have rising selectivities."""
    t = lineitem_with_id(spark, sf_dir).select("lid", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag")
    return t.filter("l_linenumber % 2 = 1"), t.filter("l_linenumber % 2 = 0"), both_ways(keys), "lid", "lid"


def jobs(spark: SparkSession, sf_dir: str, query: int = 1) -> Workload:
    """Customers as jobs, suppliers as machines: 1 nation, 2 nation and segment, 3 nation and balance, 4 two inequalities."""
    c, s = load(spark, sf_dir, "customer"), load(spark, sf_dir, "supplier")
    c = c.withColumn("c_mem", F.col("c_custkey") % 50)
    s = s.withColumn("s_mem", F.col("s_suppkey") % 50).withColumn("s_segment", F.element_at(F.array(*[F.lit(x) for x in SEGMENTS]), (F.col("s_suppkey") % 5 + 1).cast("int")))
    on = {
        1: "r.c_nationkey = s.s_nationkey",
        2: "r.c_nationkey = s.s_nationkey AND r.c_mktsegment = s.s_segment",
        3: "r.c_nationkey = s.s_nationkey AND r.c_acctbal < s.s_acctbal",
        4: "r.c_acctbal < s.s_acctbal AND r.c_mem < s.s_mem",
    }[query]
    return c, s, on, "c_custkey", "s_suppkey"


def balances(spark: SparkSession, sf_dir: str, factor: float = 1.0) -> Workload:
    """One inequality; ``factor`` scales the S side and so the selectivity."""
    s = load(spark, sf_dir, "supplier").withColumn("s_acctbal", F.col("s_acctbal") * factor)
    return load(spark, sf_dir, "customer"), s, "r.c_acctbal < s.s_acctbal", "c_custkey", "s_suppkey"


def attribution(spark: SparkSession, sf_dir: str, value: bool = False) -> Workload:
    """Views and later purchases of a user, with a larger value if asked."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "value", "event_type")
    on = "r.user_id = s.user_id AND r.ts < s.ts" + (" AND r.value < s.value" if value else "")
    return e.filter("event_type = 'view'"), e.filter("event_type = 'purchase'"), on, "event_id", "event_id"


def turns(spark: SparkSession, sf_dir: str) -> Workload:
    """User turns and later assistant turns of a conversation; a row's id is conversation and turn."""
    t = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    return t.filter("role = 'user'"), t.filter("role = 'assistant'"), "r.conv_id = s.conv_id AND r.turn < s.turn", ["conv_id", "turn"], ["conv_id", "turn"]


def prices(spark: SparkSession, sf_dir: str, both: bool = True) -> Workload:
    """Open and filled orders of a higher price, and a later date if asked."""
    t = load(spark, sf_dir, "orders")
    on = "r.o_totalprice < s.o_totalprice" + (" AND r.o_orderdate < s.o_orderdate" if both else "")
    return t.filter("o_orderstatus = 'O'"), t.filter("o_orderstatus = 'F'"), on, "o_orderkey", "o_orderkey"


def parts(spark: SparkSession, sf_dir: str, width: int = 1, price: bool = False, third: bool = False) -> Workload:
    """Parts and lines whose quantity is over the part's size, both coarsened by ``width``: few groups."""
    p = load(spark, sf_dir, "part").withColumn("size_w", F.floor(F.col("p_size") / width)).withColumn("p_mod", F.floor(F.col("p_partkey") % 100 / width))
    li = lineitem_with_id(spark, sf_dir).withColumn("qty_w", F.floor(F.col("l_quantity") / width)).withColumn("l_sup", F.floor(F.col("l_suppkey") / width))
    on = "r.size_w < s.qty_w" + (" AND r.p_retailprice < s.l_extendedprice" if price else "") + (" AND r.p_mod < s.l_sup" if third else "")
    return p, li, on, "p_partkey", "lid"


def ten_inequalities(spark: SparkSession, sf_dir: str, shift: float = 0.0) -> Workload:
    """Ten inequalities on all lines of either status; ``shift`` raises the S side and so the selectivity."""
    cols = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    t = lineitem_with_id(spark, sf_dir).withColumn("day", F.datediff("l_shipdate", F.lit("1992-01-01"))).withColumn("unit", F.col("l_extendedprice") / F.col("l_quantity"))
    r = t.filter("l_linestatus = 'O'").select("lid", *[F.col(c).cast("double").alias(c) for c in [*cols, "day", "unit"]])
    span = {"l_orderkey": 60_000, "l_partkey": 20_000, "l_suppkey": 1000, "l_linenumber": 7, "l_quantity": 50, "l_extendedprice": 100_000, "l_discount": 0.1, "l_tax": 0.08, "day": 2600, "unit": 2000}
    s = t.filter("l_linestatus = 'F'").select("lid", *[(F.col(c).cast("double") + shift * span[c]).alias(c) for c in span])
    return r, s, " AND ".join(f"r.{c} < s.{c}" for c in span), "lid", "lid"


def near_vectors(spark: SparkSession, sf_dir: str, cosine: float = 0.3) -> Workload:
    """Vectors of small and large labels with a cosine over a limit: a predicate that only a residual can say."""
    t = load(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"), "label")
    t = t.withColumn("norm", F.expr("sqrt(aggregate(transform(e, x -> x * x), 0D, (a, x) -> a + x))"))  # once a row, not once a pair
    dot = "aggregate(zip_with(r.e, s.e, (x, y) -> x * y), 0D, (a, x) -> a + x)"
    return t.filter("label < 5"), t.filter("label >= 5"), f"(try_divide({dot}, r.norm * s.norm) > {cosine})", "vec_id", "vec_id"


def contained_texts(spark: SparkSession, sf_dir: str) -> Workload:
    """Benchmark items and documents that contain them."""
    return load(spark, sf_dir, "benchmark"), load(spark, sf_dir, "documents").select("doc_id", "text"), "contains(s.text, r.text)", "item_id", "doc_id"


def same_host(spark: SparkSession, sf_dir: str) -> Workload:
    """Even and odd pages of one host, the odd one longer."""
    t = load(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.length("html").alias("size"))
    return t.filter("page_id % 2 = 0"), t.filter("page_id % 2 = 1"), "r.host = s.host AND r.size < s.size", "page_id", "page_id"


def own_rules(spark: SparkSession, sf_dir: str) -> Workload:
    """Events whose own props choose how they compare with a supplier: larger, smaller or equal in kind."""
    e = load(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int")).withColumn("user_kind", F.col("user_id") % 25).filter("event_type = 'signup'")
    s = load(spark, sf_dir, "supplier")
    rule = "(CASE r.k % 3 WHEN 0 THEN r.value * 10 < s.s_acctbal WHEN 1 THEN r.value * 10 > s.s_acctbal ELSE r.user_kind = s.s_nationkey END)"
    return e.select("event_id", "k", "value", "user_kind"), s.select("s_suppkey", "s_acctbal", "s_nationkey"), rule, "event_id", "s_suppkey"


def all_or_none(spark: SparkSession, sf_dir: str, group: int, f: float) -> Workload:
    """Customers and suppliers in groups of ``group`` by number; a share ``f`` of the customers' groups, in twentieths, fits every group of suppliers under three inequalities, the others none."""
    c, s = load(spark, sf_dir, "customer"), load(spark, sf_dir, "supplier")
    g, h = F.expr(f"c_custkey DIV {group}"), F.expr(f"s_suppkey DIV {group}") + 10**12
    r = c.select("c_custkey", F.when(g % 20 < round(20 * f), g).otherwise(g + 10**15).alias("a"), g.alias("b"), g.alias("c"))
    return r, s.select("s_suppkey", *(h.alias(x) for x in "abc")), "r.a < s.a AND r.b < s.b AND r.c < s.c", "c_custkey", "s_suppkey"


def ten_draws(spark: SparkSession, sf_dir: str, sel: float) -> Workload:
    """Suppliers against suppliers under ten inequalities of overall selectivity ``sel``, over columns drawn by their numbers."""
    ids = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id"))
    top_r, top_s, on = ten_tops(sel)
    side = lambda k, top: ids.select("id", *(F.expr(draw_sql(1, f"c{i}{k}", top)).cast("long").alias(f"c{i}") for i in range(1, 11)))
    return side("r", top_r), side("s", top_s), on, "id", "id"


def nations(spark: SparkSession, sf_dir: str) -> Workload:
    """Nations and regions: the smallest case."""
    return load(spark, sf_dir, "nation"), load(spark, sf_dir, "region"), "r.n_regionkey = s.r_regionkey", "n_nationkey", "r_regionkey"


WORKLOADS: dict[str, Callable[[SparkSession, str], Workload]] = {
    "w6": ten_inequalities, "w7": lambda a, b: parts(a, b, 5, True, True), "w8": parts, "w9": orders, "w10": lineitem_keys, "w11": balances, "w12": prices, "w13a": lambda a, b: jobs(a, b, 2),
    "w13b": lambda a, b: jobs(a, b, 3), "w13c": lambda a, b: jobs(a, b, 4), "w14": attribution, "w15": lambda a, b: attribution(a, b, True), "w16": docs, "w17": lambda a, b: docs(a, b, True),
    "w18": turns, "w19": near_vectors, "w19_text": contained_texts, "w19_host": same_host, "w21": own_rules,
}
