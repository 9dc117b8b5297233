"""Readers and writers of triples, batches, statistics, encoded triples and answers."""

from __future__ import annotations

import json
import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model import Batch, Const, OptionalQuery, PatternQuery, Term, TriplePattern, Var

#: Subject, predicate and object of an N-Triples line.
NTRIPLE = r'^\s*(?:<([^>]*)>|(_:\S+))\s+<([^>]*)>\s+(?:<([^>]*)>|(_:\S+)|"((?:[^"\\]|\\.)*)"(?:\^\^<([^>]*)>|@\S+)?)\s*\.\s*(?:#.*)?$'


def read_triples(spark: SparkSession, path: str, fmt: str = "ntriples") -> DataFrame:
    """(s, p, o, o_kind) from N-Triples text, CSV with header or JSON lines; lines that aren't triples are left out."""
    if fmt in ("csv", "json"):
        schema = "s string, p string, o string, o_kind string"
        df = spark.read.schema(schema).csv(path, header=True) if fmt == "csv" else spark.read.schema(schema).json(path)
        return df.where("s is not null and p is not null and o is not null").withColumn("o_kind", F.coalesce("o_kind", F.lit("str")))
    part = lambda i: F.regexp_extract("value", NTRIPLE, i)
    lines = spark.read.text(path).where(F.col("value").rlike(NTRIPLE))
    link = F.concat(part(4), part(5))
    plain = F.regexp_replace(part(6), r'\\(["\\])', "$1")
    number = part(7).rlike("#(integer|int|long|decimal|double)$")
    return lines.select(F.concat(part(1), part(2)).alias("s"), part(3).alias("p"), F.when(link != "", link).otherwise(plain).alias("o"), F.when(link != "", "iri").when(number, "int").otherwise("str").alias("o_kind"))


class NTriplesSource(DataSource):
    """spark.read.format("ntriples").load(path): N-Triples files of a folder of the driver's file system, one task each.

    For stores that only Spark reads, read_triples() gives the same rows.
    """

    @classmethod
    def name(cls) -> str:
        return "ntriples"

    def schema(self) -> str:
        return "s string, p string, o string, o_kind string"

    def reader(self, schema) -> DataSourceReader:
        return _NTriplesReader(self.options["path"])


class _File(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)


class _NTriplesReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        from pathlib import Path

        p = Path(self.path.removeprefix("file://"))
        return [_File(str(x)) for x in (sorted(p.glob("*.nt")) if p.is_dir() else [p])]

    def read(self, partition):
        line = re.compile(NTRIPLE)
        with open(partition.value, encoding="utf-8") as f:
            for text in f:
                if m := line.match(text):
                    g = [x or "" for x in m.groups()]
                    link = g[3] + g[4]
                    kind = "iri" if link else "int" if re.search("#(integer|int|long|decimal|double)$", g[6]) else "str"
                    yield g[0] + g[1], g[2], link or re.sub(r'\\(["\\])', r"\1", g[5]), kind


def read_batch(spark: SparkSession, path: str) -> Batch:
    """Queries from text files, one a line as 'qid<TAB>query'; a batch is what one driver optimizes, so it fits there."""
    from ..parser import parse_query

    rows = [r["value"].split("\t", 1) for r in spark.read.text(path).where("trim(value) <> '' and not value like '#%'").collect()]
    return sorted((parse_query(text, qid) for qid, text in rows), key=lambda q: q.qid)


def _plain(t: Term) -> list[str]:
    return ["var", t.name] if isinstance(t, Var) else [t.kind, t.lex]


def _term(x: list[str]) -> Term:
    return Var(x[1]) if x[0] == "var" else Const(x[1], x[0])


def query_to_json(q: PatternQuery | OptionalQuery) -> str:
    ps = lambda xs: [[_plain(t) for t in p.terms()] for p in xs]
    if isinstance(q, PatternQuery):
        return json.dumps({"qid": q.qid, "select": q.select, "patterns": ps(q.patterns)})
    return json.dumps({"qid": q.qid, "select": q.select, "core": ps(q.core), "branches": [ps(b) for b in q.branches]})


def query_from_json(text: str) -> PatternQuery | OptionalQuery:
    x = json.loads(text)
    ps = lambda xs: tuple(TriplePattern(*map(_term, p)) for p in xs)
    if "patterns" in x:
        return PatternQuery(x["qid"], tuple(x["select"]), ps(x["patterns"]))
    return OptionalQuery(x["qid"], tuple(x["select"]), ps(x["core"]), tuple(map(ps, x["branches"])))


def encode(triples: DataFrame) -> tuple[DataFrame, DataFrame]:
    """((p_id, s_id, o_id), (id, lex)): 64-bit hash ids, so no global sort or count; collisions are looked for and refused."""
    ids = [F.xxhash64(c).alias(f"{c}_id") for c in ("p", "s", "o")]
    terms = triples.select(F.explode(F.array("s", "p", "o")).alias("lex")).distinct().select(F.xxhash64("lex").alias("id"), "lex")
    twice = terms.groupBy("id").agg(F.count("*").alias("n")).where("n > 1").limit(1).count()
    if twice:
        raise ValueError("two terms have one hash id: encode with another hash")
    return triples.select(*ids), terms


def decode(encoded: DataFrame, dictionary: DataFrame, columns: list[str]) -> DataFrame:
    """Columns of ids back to text, by one join each."""
    for c in columns:
        encoded = encoded.join(dictionary.select(F.col("id").alias(c), F.col("lex").alias(f"{c}_lex")), c, "left").drop(c).withColumnRenamed(f"{c}_lex", c)
    return encoded


def write_answers(answers: DataFrame, path: str, fmt: str = "parquet") -> None:
    """One folder for each qid; rows of one qid may be in several files, so a large answer isn't one task's."""
    answers.write.mode("overwrite").partitionBy("qid").format(fmt).save(path)
