"""The given tables as triples: one definition of each predicate serves Spark and SQL engines alike."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "pages", "conversations", "embeddings", "benchmark")


@dataclass(frozen=True)
class Predicate:
    """p of a class of subjects: SQL of subject and object over a table; sql2 where DuckDB's text differs from Spark's."""

    name: str
    table: str
    s: str
    o: str
    kind: str = "str"
    sql2: str | None = None
    multi: bool = False


def _cents(c: str) -> str:
    return f"CAST(CAST(ROUND({c} * 100) AS BIGINT) AS STRING)"


def _str(c: str) -> str:
    return f"CAST({c} AS STRING)"


def _ref(cls: str, c: str) -> str:
    return f"concat('{cls}/', {c})"


def _mapped() -> list[Predicate]:
    out: list[Predicate] = []

    def add(table: str, s: str, **objects: tuple[str, str]) -> None:
        out.extend(Predicate(p, table, s, o, kind) for p, (o, kind) in objects.items())

    add("region", _ref("region", "r_regionkey"), rname=("r_name", "str"))
    add("nation", _ref("nation", "n_nationkey"), nname=("n_name", "str"), inRegion=(_ref("region", "n_regionkey"), "iri"))
    add("customer", _ref("customer", "c_custkey"), cname=("c_name", "str"), custNation=(_ref("nation", "c_nationkey"), "iri"), segment=("c_mktsegment", "str"), cbal=(_cents("c_acctbal"), "int"))
    add("supplier", _ref("supplier", "s_suppkey"), sname=("s_name", "str"), suppNation=(_ref("nation", "s_nationkey"), "iri"), sbal=(_cents("s_acctbal"), "int"))
    add("part", _ref("part", "p_partkey"), pname=("p_name", "str"), brand=("p_brand", "str"), ptype=("p_type", "str"), psize=(_str("p_size"), "int"), pprice=(_cents("p_retailprice"), "int"))
    add("orders", _ref("order", "o_orderkey"), placedBy=(_ref("customer", "o_custkey"), "iri"), ostatus=("o_orderstatus", "str"), ototal=(_cents("o_totalprice"), "int"), odate=(_str("CAST(o_orderdate AS DATE)"), "date"), oprio=("o_orderpriority", "str"))
    item = "concat('item/', l_orderkey, '/', l_linenumber, '/', l_rank)"
    add("items", item, ofOrder=(_ref("order", "l_orderkey"), "iri"), ofPart=(_ref("part", "l_partkey"), "iri"), bySupplier=(_ref("supplier", "l_suppkey"), "iri"), lineno=(_str("l_linenumber"), "int"), qty=(_cents("l_quantity"), "int"), xprice=(_cents("l_extendedprice"), "int"), disc=(_cents("l_discount"), "int"), tax=(_cents("l_tax"), "int"), rflag=("l_returnflag", "str"), lstatus=("l_linestatus", "str"), sdate=(_str("CAST(l_shipdate AS DATE)"), "date"))
    add("events", _ref("event", "event_id"), byUser=(_ref("customer", "user_id"), "iri"), etype=("event_type", "str"), ets=(_str("CAST(ts AS DATE)"), "date"), evalue=(_cents("value"), "int"))
    out.append(Predicate("eprop", "events", _ref("event", "event_id"), "get_json_object(props, '$.k')", "int", "json_extract_string(props, '$.k')"))
    add("documents", _ref("doc", "doc_id"), lang=("lang", "str"), source=("source", "str"), nchars=(_str("n_chars"), "int"))
    add("labels", _ref("doc", "doc_id"), quality=(_str("quality"), "int"), toxic=(_str("toxic"), "int"))
    add("pages", _ref("page", "page_id"), url=("url", "str"))
    out.append(Predicate("host", "pages", _ref("page", "page_id"), "regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)"))
    out.append(Predicate("linksTo", "pages", _ref("page", "page_id"), "explode(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))", "str", "unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))", True))
    add("conversations", "concat('turn/', conv_id, '/', turn)", inConv=(_ref("conv", "conv_id"), "iri"), turnNo=(_str("turn"), "int"), role=("role", "str"))
    add("embeddings", _ref("vec", "vec_id"), vlabel=(_str("label"), "int"))
    add("benchmark", _ref("bench", "item_id"), btext=("text", "str"))
    return out


SYNTHETIC = [f"P{i:02d}" for i in range(1, 51)]
PREDICATES: dict[str, Predicate] = {p.name: p for p in _mapped()} | {p: Predicate(p, "synthetic", "s", "o", "int") for p in SYNTHETIC}

#: lineitem has no key: rows of one order and line are ranked by all other columns.
ITEMS_SQL = "SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS l_rank FROM lineitem"


def threshold(i: int) -> int:
    """Parts in a thousand of the customers that have synthetic predicate i, before rounding to the hash."""
    return int(10 + 390 * ((i - 1) / 49) ** 2)


def _has(c: str, i: str, thr: str) -> str:
    return f"({c} * 7919 + {i} * 104729 + ({c} * {i} % 9973) * 31) % 10000 < 10 * {thr}"


def family_sql(table: str, s: str, c: str) -> str:
    """DuckDB SQL of the family over a table: s names a subject, c is its number."""
    kinds = ", ".join(f"('P{i:02d}', {i}, {threshold(i)})" for i in range(1, 51))
    return f"SELECT {s} AS s, v.p AS p, CAST(row_number() OVER (PARTITION BY v.p ORDER BY {c}) AS STRING) AS o FROM {table}, (VALUES {kinds}) AS v(p, i, thr) WHERE " + _has(c, "v.i", "v.thr")


SYNTHETIC_SQL = family_sql("customer", "concat('customer/', c_custkey)", "c_custkey")


def load_table(spark: SparkSession, directory: str, name: str) -> DataFrame:
    """A given table as it is; columns are pruned and filters pushed by what is asked of it."""
    return spark.read.parquet(f"{directory}/{name}.parquet")


def items(lineitem: DataFrame) -> DataFrame:
    """lineitem with l_rank: a sort inside (order, line), whose groups are tiny, so it is one shuffle whatever the size."""
    from pyspark.sql import Window

    w = Window.partitionBy("l_orderkey", "l_linenumber").orderBy("l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
    return lineitem.withColumn("l_rank", F.row_number().over(w))


def running_family(keys: DataFrame, ranges: int = 16) -> DataFrame:
    """(s, p, o) of subjects (c long, s): which have which of 50 predicates is a function of c; objects count them by c.

    The running count goes by ranges of c: counts of (predicate, range) are small and their sums give each range its start,
    so no task holds a whole predicate.
    """
    from pyspark.sql import Window

    spark = keys.sparkSession
    kinds = spark.createDataFrame([(p, i + 1, threshold(i + 1)) for i, p in enumerate(SYNTHETIC)], "p string, i int, thr int")
    rows = keys.crossJoin(F.broadcast(kinds)).where(_has("c", "i", "thr")).select("c", "s", "p")
    ends = keys.agg(F.min("c").alias("lo"), F.max("c").alias("hi"))
    rows = rows.crossJoin(F.broadcast(ends)).withColumn("r", F.floor((F.col("c") - F.col("lo")) * ranges / (F.col("hi") - F.col("lo") + 1))).drop("lo", "hi")
    counts = rows.groupBy("p", "r").agg(F.count("*").alias("n"))
    starts = counts.select("p", "r", (F.sum("n").over(Window.partitionBy("p").orderBy("r")) - F.col("n")).alias("start"))
    inside = F.row_number().over(Window.partitionBy("p", "r").orderBy("c"))
    out = rows.withColumn("k", inside).join(starts, ["p", "r"])
    return out.select("s", "p", (F.col("k") + F.col("start")).cast("string").alias("o"))


def synthetic_predicates(customer: DataFrame, ranges: int = 16) -> DataFrame:
    return running_family(customer.select(F.col("c_custkey").alias("c"), F.concat(F.lit("customer/"), "c_custkey").alias("s")), ranges)


def base_table(spark: SparkSession, directory: str, name: str) -> DataFrame:
    if name == "items":
        return items(load_table(spark, directory, "lineitem"))
    if name == "synthetic":
        return synthetic_predicates(load_table(spark, directory, "customer"))
    return load_table(spark, directory, name)


def predicate_rows(spark: SparkSession, directory: str, name: str, items: DataFrame | None = None, ranked: bool = True) -> DataFrame:
    """(s, o) of one predicate, straight from its table.

    items: a written table of items with their subjects, read instead of ranking lineitem where it has the predicate's columns.
    not ranked: all items have one subject, for counts that don't tell items apart; nothing is ranked or shuffled for it.
    """
    p = PREDICATES[name]
    if p.table == "items" and items is not None and set(object_columns(name)) <= set(items.columns):
        return items.select("s", F.expr(p.o).alias("o"))
    if p.table == "items" and not ranked:
        named = F.when(F.col("l_orderkey").isNotNull() & F.col("l_linenumber").isNotNull(), "item")
        return load_table(spark, directory, "lineitem").select(named.alias("s"), F.expr(p.o).alias("o"))
    df = base_table(spark, directory, p.table)
    if p.table == "synthetic":
        return df.where(F.col("p") == name).select("s", "o")
    return df.select(F.expr(p.s).alias("s"), F.expr(p.o).alias("o"))


def object_columns(name: str) -> list[str]:
    """The columns of lineitem that an item predicate's object is made of."""
    return re.findall(r"\bl_\w+", PREDICATES[name].o)


def triples_of(spark: SparkSession, directory: str, predicates: list[str] | None = None, multi: bool = True, items: DataFrame | None = None, ranked: bool = True) -> DataFrame:
    """(s, p, o, o_kind, o_num, o_ts) of the predicates (all by default), a union that keeps duplicates.

    A filter on p prunes the union to the parts that can match.  items and ranked are those of predicate_rows.
    """
    names = predicates or [p.name for p in PREDICATES.values() if p.table != "synthetic" and (multi or not p.multi)] + (["*synthetic"] if predicates is None else [])
    out = None
    synthetic = [n for n in names if n == "*synthetic" or PREDICATES[n].table == "synthetic"]
    for n in [x for x in names if x not in synthetic]:
        part = predicate_rows(spark, directory, n, items, ranked).select("s", F.lit(n).alias("p"), "o", F.lit(PREDICATES[n].kind).alias("o_kind"))
        out = part if out is None else out.unionByName(part)
    if synthetic:
        part = base_table(spark, directory, "synthetic").withColumn("o_kind", F.lit("int"))
        part = part if "*synthetic" in synthetic else part.where(F.col("p").isin(synthetic))
        out = part if out is None else out.unionByName(part)
    out = out.where("s is not null and o is not null")
    return out.withColumn("o_num", F.when(F.col("o_kind") == "int", F.expr("try_cast(o AS double)"))).withColumn("o_ts", F.when(F.col("o_kind") == "date", F.expr("try_cast(o AS timestamp)")))


def predicate_sql(name: str) -> str:
    """DuckDB SQL of one predicate's (s, o)."""
    p = PREDICATES[name]
    if p.table == "synthetic":
        return f"SELECT s, o FROM ({SYNTHETIC_SQL}) WHERE p = '{name}'"
    table = f"({ITEMS_SQL})" if p.table == "items" else p.table
    return f"SELECT {p.s} AS s, {p.sql2 or p.o} AS o FROM {table}"
