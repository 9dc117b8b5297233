"""Three physical layouts of triples behind one protocol: scan a pattern, get its bindings."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from typing import Protocol

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Const, TriplePattern, Var
from .triples import PREDICATES, base_table, predicate_rows, triples_of


class Layout(Protocol):
    name: str

    def scan(self, t: TriplePattern) -> DataFrame: ...

    def scan_star(self, ts: Sequence[TriplePattern]) -> tuple[DataFrame, list[int]]: ...


def constant(x: Const, code: Callable[[str], int | None] | None = None) -> Column:
    """A constant term as the layout holds it; code: the number of a term, None where no term has its text."""
    return F.lit(x.lex) if code is None else F.lit(code(x.lex)).cast("long")


def bind(rows: DataFrame, t: TriplePattern, equality: str = "lexical", code: Callable[[str], int | None] | None = None) -> DataFrame:
    """Filters rows (s, p, o) by the pattern's constants and repeated variables; a column for each variable."""
    names: dict[str, str] = {}
    for at, x in zip("spo", t.terms(), strict=True):
        if isinstance(x, Const):
            if at in rows.columns:
                rows = rows.where(F.col(at) == constant(x, code if at != "p" else None))
                if at == "o" and equality == "typed" and "o_kind" in rows.columns:
                    rows = rows.where(F.col("o_kind") == x.kind)
        elif x.name in names:
            rows = rows.where(F.col(at) == F.col(names[x.name]))
        else:
            names[x.name] = at
    return rows.select(*[F.col(at).alias(v) for v, at in names.items()])


class TripleTableLayout:
    """One table of all triples, partitioned by p when written: a constant predicate prunes to its folder."""

    name = "triple"

    def __init__(self, triples: DataFrame, equality: str = "lexical", code: Callable[[str], int | None] | None = None):
        self.triples, self.equality, self.code = triples, equality, code

    def scan(self, t: TriplePattern) -> DataFrame:
        return bind(self.triples, t, self.equality, self.code)

    def scan_star(self, ts: Sequence[TriplePattern]) -> tuple[DataFrame, list[int]]:
        return self.scan(ts[0]), [0]


class PredicateTablesLayout:
    """A table (s, o) for each predicate, made on demand from the given tables or read from a folder for each."""

    name = "predicate"
    code = None

    def __init__(self, spark: SparkSession, directory: str, written: bool = False, items: DataFrame | None = None):
        self.spark, self.directory, self.written, self.items = spark, directory, written, items
        self._held: dict[str, DataFrame] = {}

    def table(self, p: str) -> DataFrame:
        if p not in self._held:
            self._held[p] = self.spark.read.parquet(f"{self.directory}/{p}") if self.written else predicate_rows(self.spark, self.directory, p, self.items).where("s is not null and o is not null")
        return self._held[p]

    def names(self) -> list[str]:
        return list(PREDICATES)

    def scan(self, t: TriplePattern) -> DataFrame:
        if isinstance(t.p, Const):
            if t.p.lex not in PREDICATES and not self.written:
                return self.spark.createDataFrame([], ", ".join(f"`{v}` string" for v in t.vars()) or "none string")
            return bind(self.table(t.p.lex), t, code=self.code)
        out = None
        for p in self.names():
            part = self.table(p).withColumn("p", F.lit(p))
            out = part if out is None else out.unionByName(part)
        return bind(out, t, code=self.code)

    def scan_star(self, ts: Sequence[TriplePattern]) -> tuple[DataFrame, list[int]]:
        return self.scan(ts[0]), [0]


class PropertyLayout(PredicateTablesLayout):
    """A row for each subject, a column for each single-valued predicate: a star on one class is one scan without joins."""

    name = "property"

    def scan_star(self, ts: Sequence[TriplePattern]) -> tuple[DataFrame, list[int]]:
        """Bindings of the first pattern and all others on its subject that its table can answer with it."""
        first = ts[0]
        home = PREDICATES.get(first.p.lex) if isinstance(first.p, Const) else None
        if home is None or home.table == "synthetic" or home.multi:
            return self.scan(first), [0]
        fit = [i for i, t in enumerate(ts) if t.s == first.s and isinstance(t.p, Const) and (p := PREDICATES.get(t.p.lex)) and p.table == home.table and not p.multi]
        df = base_table(self.spark, self.directory, home.table).select(F.expr(home.s).alias("s"), *[F.expr(PREDICATES[ts[i].p.lex].o).alias(f"o{i}") for i in fit])
        df = df.where(" and ".join(["s is not null", *[f"o{i} is not null" for i in fit]]))
        names: dict[str, Column] = {}
        for i in fit:
            for at, x in (("s", ts[i].s), (f"o{i}", ts[i].o)):
                if isinstance(x, Const):
                    df = df.where(F.col(at) == x.lex)
                elif x.name in names:
                    df = df.where(names[x.name] == F.col(at))
                else:
                    names[x.name] = F.col(at)
        return df.select(*[c.alias(v) for v, c in names.items()]), fit


def layout_of(spark: SparkSession, directory: str, kind: str, batch: Sequence[str] = ()) -> Layout:
    """batch: predicates to be joined.  Where they have more than one of items, the triple and the predicate layout read items
    from a table written once in the session, in buckets of subjects, so that joins on items shuffle none of them."""
    from .store import item_table

    own = [p for p in batch if p in PREDICATES and PREDICATES[p].table == "items"]
    items = item_table(spark, directory, own) if len(own) > 1 and kind != "property" else None
    if kind == "triple":
        return TripleTableLayout(triples_of(spark, directory, items=items))
    return PredicateTablesLayout(spark, directory, items=items) if kind == "predicate" else PropertyLayout(spark, directory)


def write_layout(triples: DataFrame, path: str, kind: str = "triple", copies: Sequence[str] = ("spo",), files: int = 8) -> None:
    """triple: folders by p, sorted by the copy's leading end inside files, so that constants skip row groups by min and max;
    predicate: a folder of (s, o) for each predicate.  Copy spo serves bound subjects, ops bound objects."""
    for copy in copies:
        lead = "s" if copy == "spo" else "o"
        spread = triples.repartition(files, "p", F.pmod(F.xxhash64(lead), F.lit(files))).sortWithinPartitions("p", lead)
        writer = spread.write.mode("overwrite").option("parquet.bloom.filter.enabled#" + lead, "true")
        if kind == "triple":
            writer.partitionBy("p").parquet(f"{path}/{copy}")
        else:
            for p in [r["p"] for r in triples.select("p").distinct().collect()]:
                spread.where(F.col("p") == p).select("s", "o").write.mode("overwrite").parquet(f"{path}/{p}" if len(copies) == 1 else f"{path}/{copy}/{p}")


class WrittenTriples:
    """The triple layout over written copies: the copy is chosen by the bound end."""

    name = "written"

    def __init__(self, spark: SparkSession, path: str, copies: Sequence[str] = ("spo",)):
        self.tables = {c: spark.read.parquet(f"{path}/{c}") for c in copies}

    def scan(self, t: TriplePattern) -> DataFrame:
        copy = "ops" if isinstance(t.o, Const) and "ops" in self.tables else next(iter(self.tables))
        return bind(self.tables[copy].select("s", "p", "o"), t)

    def scan_star(self, ts: Sequence[TriplePattern]) -> tuple[DataFrame, list[int]]:
        return self.scan(ts[0]), [0]
