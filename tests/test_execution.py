"""Semantics, sharing and distribution on hand data and on the smallest tables."""

import duckdb
import pytest

from patternshare import catalog
from patternshare.model import OptionalQuery, PatternQuery, pattern
from patternshare.operators.compile import compile_core, evaluate
from patternshare.operators.execute import check_equivalence, distribute, eval_optional, run_batch, run_bundle, run_strategy
from patternshare.operators.statistics import collect_statistics, load_stats, save_stats
from patternshare.plans.cost import CostModel, Statistics
from patternshare.plans.refine import Options
from patternshare.plans.rewrite import flatten_optional, optimize_batch
from patternshare.sources.layouts import TripleTableLayout, WrittenTriples, layout_of, write_layout
from patternshare.sources.readers import decode, encode, query_from_json, query_to_json, read_batch, read_triples
from patternshare.workload import BATTERY_AB, BATTERY_E, Settings, make_batch, mix_query, shape

D = "/root/testdata/sf0.001"
PEOPLE = [("u1", "label", "Ann", "str"), ("u1", "code", "77", "int"), ("u1", "mail", "m1", "str"), ("u1", "mail", "m2", "str"), ("u1", "site", "w1", "str"), ("u2", "label", "Ben", "str"), ("u2", "code", "77", "str"), ("u3", "label", "Cy", "str"), ("u3", "code", "77", "str"), ("u3", "site", "w3", "str"), ("u4", "label", "Di", "str"), ("u4", "code", "88", "str")]
QUERY = OptionalQuery.of("p", "?u label ?n . ?u code 77", ["?u mail ?m", "?u site ?w"], ["n", "m", "w"])
FIVE = {("Ann", "m1", None), ("Ann", "m2", None), ("Ann", None, "w1"), ("Ben", None, None), ("Cy", None, "w3")}


@pytest.fixture(scope="module")
def people(spark):
    return TripleTableLayout(spark.createDataFrame(PEOPLE, "s string, p string, o string, o_kind string").persist())


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.mark.parametrize(("semantics", "want"), [("independent", FIVE), ("left_union", FIVE | {("Cy", None, None)}), ("chained", {("Ann", "m1", "w1"), ("Ann", "m2", "w1"), ("Ben", None, None), ("Cy", None, "w3")})])
def test_optional_semantics(people, semantics, want):
    got = rows(eval_optional(QUERY, people, None, semantics))
    assert len(got) == len(want) and set(got) == want


def test_typed_equality(spark, people):
    from patternshare.model import Const

    typed = TripleTableLayout(people.triples, "typed")
    q = OptionalQuery("p", QUERY.select, (QUERY.core[0], pattern("?u", "code", Const("77", "int"))), QUERY.branches)
    assert set(rows(eval_optional(q, typed))) == {r for r in FIVE if r[0] == "Ann"}


def test_flattening(people):
    assert [evaluate(p, people).count() for p in flatten_optional(QUERY)] == [3, 2, 2]
    stats = collect_statistics(people.triples, QUERY.core)
    got, _ = run_batch(optimize_batch([QUERY], stats), people, stats)
    assert set(rows(got["p"])) == FIVE


def test_special_patterns(spark):
    t = TripleTableLayout(spark.createDataFrame([("a", "P", "a"), ("a", "P", "b"), ("b", "Q", "a"), ("b", "P", "c"), ("a", "P", "b")], "s string, p string, o string"))
    one = lambda text: rows(compile_core(PatternQuery.of("x", text).patterns, t))
    assert one("?x P ?x") == [("a",)]
    assert one("?x P ?y . ?y Q ?x") == [("a", "b")] * 2 or one("?x P ?y . ?y Q ?x") == [("b", "a")] * 2
    assert len(one("?x P ?y . b Q a")) == 4 and one("?x P ?y . b Q zz") == []
    assert len(one("?x P ?y . ?u Q ?v")) == 4
    assert ("Q", "a") in one("b ?p ?x")
    assert rows(evaluate(PatternQuery.of("x", "?x ?p ?y . ?x Q a", ["p", "y"]), t)) == [("P", "c"), ("Q", "a")]


def test_nonnull_rule_misses_and_flag_does_not(spark):
    t = TripleTableLayout(spark.createDataFrame([("a", "P", "1"), ("b", "P", "1"), ("a", "Q", "k"), ("b", "R", "z")], "s string, p string, o string"))
    batch = [PatternQuery.of("x", "?s P ?o . ?s Q k", ["s"]), PatternQuery.of("y", "?s P ?o . ?s R ?z", ["s"])]
    stats = collect_statistics(t.triples, [p for q in batch for p in q.patterns])
    plan = optimize_batch(batch, stats, "structure_only")
    assert plan.n_queries == 1
    exact = distribute(run_bundle(plan.queries[0], t, stats))
    assert rows(exact["x"]) == [("a",)] and rows(exact["y"]) == [("b",)]
    loose = distribute(run_bundle(plan.queries[0], t, stats), "nonnull")
    assert rows(loose["x"]) == [("a",), ("b",)]


@pytest.mark.parametrize("strategy", ["structure_only", "cost_aware", "min_cost", "grouping_only", "no_grouping"])
def test_equivalence_on_battery(spark, strategy):
    stats = catalog.statistics(spark, D, BATTERY_AB)
    plan = optimize_batch(BATTERY_AB, stats, strategy)
    assert check_equivalence(BATTERY_AB[:4] + BATTERY_AB[6:], optimize_batch(BATTERY_AB[:4] + BATTERY_AB[6:], stats, strategy), layout_of(spark, D, "property"), stats)
    assert plan.n_queries <= 10


def test_golden_plans(spark):
    d = "/root/testdata/sf0.01"
    stats = catalog.statistics(spark, d, [*BATTERY_AB, *BATTERY_E])
    cost = lambda b, how, **o: (p := optimize_batch(b, stats, how, Options(**o))).est_cost and (round(p.est_cost), p.n_queries)
    assert cost(BATTERY_AB, "independent") == (1227, 10)
    for s in (2, 3, 4):
        assert cost(BATTERY_AB, "cost_aware", s=s) == (446, 4)
    assert cost(BATTERY_AB, "cost_aware", s=1) == (499, 6)
    assert cost(BATTERY_AB, "structure_only") == cost(BATTERY_AB, "min_cost") == (446, 4)
    assert cost(BATTERY_E, "independent") == (210, 4)
    assert cost(BATTERY_E, "structure_only") == (15000, 1)
    for s in (1, 2, 3, 4):
        assert cost(BATTERY_E, "cost_aware", s=s) == (105, 2)


def test_core_is_read_once(spark):
    stats = catalog.statistics(spark, D, BATTERY_AB)
    plan = optimize_batch(BATTERY_AB[:3], stats)
    r = run_bundle(plan.queries[0], layout_of(spark, D, "predicate"), stats, "cache")
    text = r.long()._jdf.queryExecution().executedPlan().toString()
    branches = text.replace(r.core._jdf.queryExecution().executedPlan().toString(), "")
    assert branches.count("InMemoryTableScan") >= 3 and "customer.parquet" not in branches.split("InMemoryRelation")[0]
    r.release()


@pytest.mark.parametrize("share", ["cache", "table", "exchange", "none"])
def test_sharing_modes_agree(spark, share):
    stats = catalog.statistics(spark, D, BATTERY_AB)
    plan = optimize_batch(BATTERY_AB[:2], stats)
    got, res = run_batch(plan, layout_of(spark, D, "predicate"), stats, share)
    assert {q: df.count() for q, df in got.items()} == {"A1": 14, "A2": 65}


def test_empty_answers_keep_schema(spark):
    got = catalog.member(BATTERY_AB, "B1")(spark, D)
    assert got.columns == ["i", "p", "s"] and got.count() == 0


def test_reports(spark):
    stats = catalog.statistics(spark, D, BATTERY_E)
    layout = layout_of(spark, D, "predicate")
    got = {s: run_strategy(BATTERY_E, s, layout, stats) for s in ("independent", "structure_only", "cost_aware", "materialize", "one_job")}
    assert len({tuple(sorted(r.answers.items())) for r in got.values()}) == 1
    assert got["structure_only"].n_queries < got["cost_aware"].n_queries < got["independent"].n_queries


def test_generated_batches(spark):
    sizes = {f"P{i:02d}": 20 * i for i in range(1, 51)}
    batch, planted = make_batch(Settings(m=40), sizes)
    assert batch == make_batch(Settings(m=40), sizes)[0] and len(batch) == 40 and sum(map(len, planted)) == 36
    assert all(len(q.patterns) == 6 for q in batch)
    stats = Statistics(sum(sizes.values()), {p: (n, n, n) for p, n in sizes.items()})
    few, most = (optimize_batch(batch, stats, s) for s in ("structure_only", "cost_aware"))
    assert few.n_queries <= most.n_queries <= 40 and most.est_cost <= CostModel(stats).plan(batch)


def test_shapes():
    import random

    assert len(shape("circle", 4)) == 4 and shape("star", 2) == [("?v0", "?v1"), ("?v0", "?v2")]
    with pytest.raises(ValueError):
        shape("circle", 5)
    assert all(len(mix_query(n, random.Random(n))) == n for n in range(1, 9))


def test_readers(spark, tmp_path):
    (tmp_path / "a.nt").write_text('<u1> <label> "A \\"b\\"" .\n<u1> <age> "7"^^<http://www.w3.org/2001/XMLSchema#integer> .\n_:x <knows> <u1> . # note\nnonsense\n')
    want = [("_:x", "knows", "u1", "iri"), ("u1", "age", "7", "int"), ("u1", "label", 'A "b"', "str")]
    assert rows(read_triples(spark, str(tmp_path / "a.nt"))) == want
    from patternshare.sources.readers import NTriplesSource

    spark.dataSource.register(NTriplesSource)
    assert rows(spark.read.format("ntriples").load(str(tmp_path))) == want
    (tmp_path / "batch.txt").write_text("b\tselect ?x where { ?x P k }\na\tselect * where { ?x P ?y optional { ?y Q ?z } }\n")
    batch = read_batch(spark, str(tmp_path / "batch.txt"))
    assert [q.qid for q in batch] == ["a", "b"] and [query_from_json(query_to_json(q)) for q in batch] == batch
    ids, terms = encode(spark.createDataFrame(PEOPLE, "s string, p string, o string, k string"))
    assert rows(decode(ids, terms, ["s_id", "p_id", "o_id"]).select("s_id", "p_id", "o_id")) == sorted(x[:3] for x in PEOPLE)


def test_written_layout_and_stats(spark, tmp_path):
    from patternshare.sources.triples import triples_of

    t = triples_of(spark, D, ["segment", "placedBy", "custNation", "oprio"])
    write_layout(t, str(tmp_path / "t"), copies=("spo", "ops"), files=2)
    lay = WrittenTriples(spark, str(tmp_path / "t"), ("spo", "ops"))
    assert evaluate(BATTERY_AB[0], lay).count() == 14
    plan = lay.scan(pattern("?c", "segment", "BUILDING"))._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(p" in plan and "PushedFilters: [IsNotNull(o), EqualTo(o,BUILDING)" in plan
    save_stats(t, str(tmp_path / "s"), 10, 4)
    held = load_stats(spark, str(tmp_path / "s"), BATTERY_AB[0].patterns)
    assert held.objects["segment", "BUILDING"] == collect_statistics(t, BATTERY_AB[0].patterns).objects["segment", "BUILDING"]


def test_rest_buckets_are_equal_counts_by_text(spark):
    from collections import Counter

    from patternshare.operators.statistics import rest_buckets

    rows = [("a", f"t{i % 37:03d}") for i in range(200)] + [("b", "x")] * 5 + [("c", f"u{i}") for i in range(3)] + [("d", "v"), ("d", "w"), ("d", "w")]
    triples = spark.createDataFrame([("s", p, o) for p, o in rows], "s string, p string, o string").repartition(5)
    for top, buckets in ((2, 4), (1, 8), (0, 3)):
        want = set()
        for p in "abcd":
            n = Counter(o for q, o in rows if q == p)
            rest = sorted(sorted(n, key=lambda o: (-n[o], o))[top:])
            for i in range(buckets):
                first = i * (len(rest) // buckets) + min(i, len(rest) % buckets)
                part = rest[first : first + len(rest) // buckets + (i < len(rest) % buckets)]
                if part:
                    want.add((p, i + 1, part[0], part[-1], sum(n[o] for o in part), len(part)))
        assert {tuple(r) for r in rest_buckets(triples, "o", top, buckets).collect()} == want
    assert rest_buckets(triples.where("p = 'none'"), "o").count() == 0


def test_streams(spark, tmp_path):
    from patternshare.streaming.stream import BatchCollector, distinct_matches, events_stream, run_bundle_stream, windowed_counts

    src = str(tmp_path / "in")
    spark.read.parquet(f"{D}/events.parquet").repartitionByRange(3, "ts").write.parquet(src)
    stats = catalog.statistics(spark, D, BATTERY_AB)
    plan = optimize_batch([BATTERY_AB[3], PatternQuery.of("A5", "?o placedBy ?c . ?c segment BUILDING . ?e byUser ?c . ?e etype view")], stats)
    static = layout_of(spark, D, "predicate")
    bundle = next(q for q in plan.queries if "A4" in q.branches)
    streams = run_bundle_stream(bundle, static, events_stream(spark, src), stats)
    q = distinct_matches(streams["A4"], ["o", "e"], "1000 days").writeStream.format("memory").queryName("a4").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("a4").count() == 806
    w = windowed_counts(events_stream(spark, src), "all").writeStream.format("memory").queryName("w").outputMode("complete").trigger(availableNow=True).start()
    w.awaitTermination()
    assert spark.table("w").agg({"n": "sum"}).first()[0] == 1000
    (tmp_path / "q").mkdir()
    (tmp_path / "q" / "a.json").write_text('{"qid": "x", "text": "select * where { ?c segment BUILDING . ?c custNation ?n }"}\n{"qid": "y", "text": "select * where { ?c segment BUILDING . ?c cbal ?n }"}\n')
    got = BatchCollector(stats)
    got.start(spark.readStream.schema("qid string, text string").json(str(tmp_path / "q")), str(tmp_path / "c")).awaitTermination()
    assert len(got.plans) == 1 and got.plans[0].n_queries == 1


@pytest.mark.parametrize("name", ["bgp_chain", "optional_people", "shared_A3", "predicate_histogram", "synthetic_predicates", "layout_property", "last_order_of_events", "parts_near_in_price", "orders_by_sets", "data_size"])
def test_against_sql(spark, name):
    import glob
    import os

    con = duckdb.connect()
    for p in glob.glob(f"{D}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    df = catalog.queries()[name](spark, D)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({catalog.oracle_sql()[name]})").fetchall()
    assert rows(df) == sorted(want, key=str)


def test_range_and_as_of_joins(spark):
    from patternshare.functions.joins import as_of_join, range_join

    left = spark.createDataFrame([(1, "a", 5.0), (2, "a", 19.0), (3, "b", 5.0), (4, None, 5.0)], "id int, k string, at double")
    right = spark.createDataFrame([("a", 0.0, 6.0), ("a", 18.5, 45.0), ("b", 6.0, 9.0), ("a", 9.0, 1.0)], "k string, lo double, hi double")
    assert rows(range_join(left, right, "at", "lo", "hi", 10, ["k"]).select("id", "lo")) == [(1, 0.0), (2, 18.5)]
    assert rows(as_of_join(left, right, "k", "at", "lo", ["hi"]).select("id", "hi")) == [(1, 6.0), (2, 45.0), (3, None), (4, None)]


def test_imports_do_not_need_the_training_operators():
    import pathlib
    import re

    root = pathlib.Path(__file__).resolve().parents[1]
    for p in [*root.glob("patternshare/**/*.py"), root / "bench.py"]:
        if "llm" not in p.parts and p.exists():
            assert not re.search(r"\bllm\b", p.read_text()), p


def test_experiments_on_written_layouts(spark):
    """A small batch on all three layouts and strategies against SQL; measures come with it."""
    from patternshare.experiments import MAIN, batch_sql
    from patternshare.operators.execute import answer_counts
    from patternshare.sources.store import NOMINAL, experiment_store, unpivot

    batch, _ = make_batch(Settings(m=5, kappa=2, n=4, seed_size=2, constants=0.5), NOMINAL)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{D}/orders.parquet'")
    want = dict(con.execute(batch_sql(batch)).fetchall())
    store = experiment_store(spark, D)
    stats = store.statistics([p for q in batch for p in q.patterns])
    for kind, s in zip(("predicate", "triple", "property"), MAIN, strict=True):
        got = answer_counts(optimize_batch(batch, stats, s), store.layout(kind), stats, threads=2)
        assert {q.qid: got.get(q.qid, 0) for q in batch} == want, kind
    assert experiment_store(spark, D).path == store.path
    assert rows(unpivot(store.layout("property").rows).select("s", "p", "o")) == rows(store.triples())
    alone, shared = (run_strategy(batch, s, store.layout("predicate"), stats, cold=True, parse=True, measure=True) for s in ("independent", "cost_aware"))
    assert shared.answers == alone.answers == want and alone.saving(alone) == 0 and shared.rows_scanned > 0 and (shared.distribute_s > 0) == (shared.n_queries < 5)


def test_constant_at_shared_ends_and_everywhere(spark):
    import random

    some = [mix_query(6, random.Random(i), constants=1.0) for i in range(20)]
    assert any(not o.startswith("?") for q in some for _, o in q) and all(s.startswith("?") for q in some for s, _ in q)
    t = spark.createDataFrame([("a", "P", "1"), ("b", "P", "2"), ("c", "Q", "1"), ("d", "R", "1")], "s string, p string, o string")
    stats = collect_statistics(t, [pattern("?x", "P", "1")])
    assert stats.sel_term("o", pattern("?x", "P", "1").o) == 0.75 and stats.objects["P", "1"] == 1


def test_joins_go_by_matches_for_each_binding(spark):
    """A nation has few values and many customers: a join on it alone would pair every item with a nation's customers."""
    from patternshare.operators.compile import order_patterns

    n = {"brand": (48_000, 48_000, 25), "ofPart": (36_000_000, 36_000_000, 1_200_000), "ofOrder": (36_000_000, 36_000_000, 9_000_000), "placedBy": (9_000_000, 9_000_000, 900_000), "bySupplier": (36_000_000, 36_000_000, 60_000), "suppNation": (60_000, 60_000, 25), "custNation": (900_000, 900_000, 25)}
    stats = Statistics(sum(x for x, _, _ in n.values()), n)
    q = next(q for q in BATTERY_AB if q.qid == "B4")
    for known in ((), ("i", "p")):
        ps = [p for p in q.patterns if not known or p.p.lex not in ("ofPart", "brand")]
        order = [ps[i].p.lex for i in order_patterns(ps, stats, known)]
        assert order.index("custNation") > order.index("placedBy") > order.index("ofOrder")
        assert order.index("suppNation") > order.index("bySupplier")


def test_items_are_ranked_once_for_a_batch(spark):
    from patternshare.sources.store import item_table
    from patternshare.sources.triples import predicate_rows

    names = ["ofPart", "bySupplier"]
    table = item_table(spark, D, names)
    for p in names:
        assert rows(predicate_rows(spark, D, p, table)) == rows(predicate_rows(spark, D, p))
    layout = layout_of(spark, D, "predicate", names)
    plan = compile_core(PatternQuery.of("x", "?i ofPart ?p . ?i bySupplier ?s").patterns, layout).select("i")._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan and "hashpartitioning" not in plan
    plan = catalog.triples_of(spark, D, names, ranked=False).groupBy("p").count()._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan


def test_example_costs_count_items(spark, tmp_path):
    from patternshare import catalog

    spark.createDataFrame([(float(q),) for q in range(1, 51)], "l_quantity double").write.parquet(f"{tmp_path}/lineitem.parquet")
    got = {(r["strategy"], r["s"]): (r["cost"], r["n_queries"]) for r in catalog.queries()["plan_costs_example"](spark, str(tmp_path)).collect()}
    assert got["independent", 3] == (35.0, 4) and got["structure_only", 3] == (22.0, 1) and got["cost_aware", 1] == (15.0, 2) and got["cost_aware", 3] == (10.0, 1)


def test_jobs_on_batches_read_given_tables(spark, tmp_path):
    import datetime

    from patternshare import catalog

    d, day = str(tmp_path), lambda n: datetime.datetime(2024, 1, n, 5)
    log = [(1, day(1), "view"), (1, day(1), "click"), (1, day(2), "view"), (2, day(1), "view"), (2, day(1), "view"), (3, day(1), "error"), (3, day(1), None)]
    spark.createDataFrame(log, "user_id long, ts timestamp, event_type string").write.parquet(f"{d}/events.parquet")
    q = catalog.queries()
    got = {(r["a"], r["b"]): (r["jaccard"], r["n_a"], r["n_b"]) for r in q["query_jaccard"](spark, d).collect()}
    assert got == {("click+view", "view"): (0.5, 1, 2), ("click+view", "error"): (0.0, 1, 1), ("error", "view"): (0.0, 1, 2)}
    assert [tuple(r) for r in q["pair_similarities"](spark, d).collect()] == [("click+view", "view", 0.5, 1, 2)]
    assert {(r["a"], r["b"], r["n_a"], r["n_b"]) for r in q["batch_minhash"](spark, d).collect()} <= {("click+view", "view", 1, 2)}


def test_store_writes_what_is_asked_for(spark, tmp_path):
    import os

    from pyspark.sql import functions as F

    from patternshare.sources.store import RANGE_ROWS, code, decode, experiment_store

    spark.createDataFrame([(k * 7,) for k in range(40_000)], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    store = experiment_store(spark, str(tmp_path), 4)
    at = store.path.removeprefix("file://")
    assert not os.path.exists(f"{at}/triple") and not os.path.exists(f"{at}/predicate")
    got = {(r["p"], r["n"], r["top"]) for r in store.named().groupBy("p").agg(F.countDistinct("o").alias("n"), F.max(F.col("o").cast("int")).alias("top")).collect()}
    assert got == {(p, n, n) for p, n in store.sizes.items()} and len(got) == 50  # numbered 1 to n over three ranges
    assert not os.path.exists(f"{at}/predicate")
    terms = ["unit/0/0", "unit/12/3", "unit/-7/15", "17", "-4", "0"]
    coded = spark.createDataFrame([(i, code(t)) for i, t in enumerate(terms)], "i int, x long")
    assert [r[0] for r in coded.orderBy("i").select(decode("x")).collect()] == terms and code("017") is code("unit/1/16") is code("x") is None
    for kind in ("triple", "predicate", "property"):
        layout = store.layout(kind)
        assert layout.scan(pattern("?s", "P50", "5")).count() == 1 and layout.scan(pattern("?s", "P50", "05")).count() == 0
        first = layout.scan(pattern("?s", "P50", "1")).select(decode("s")).first()[0]
        assert layout.scan(pattern(first, "P50", "?o")).select(decode("o")).first()[0] == "1"
    assert round(store.statistics([pattern(first, "P50", "?o"), pattern("?s", "P50", "3")]).rows(pattern(first, "P50", "?o")), 6) == 1
    assert RANGE_ROWS < 160_000


def test_a_batch_is_walked_over_many_ranges_in_one_job(spark, monkeypatch, tmp_path):
    """Bundles, products of parts, constants and stars that meet at objects in other ranges, against SQL; one job, whatever the batch."""
    from patternshare.experiments import MAIN, batch_counts, batch_sql
    from patternshare.operators.walk import program, walkable
    from patternshare.sources import store as stores
    from patternshare.sources.triples import SYNTHETIC

    monkeypatch.setattr(stores, "RANGE_ROWS", 700)
    spark.createDataFrame([(k * 7 - 900,) for k in range(1500)] + [(None,)], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    batch, _ = make_batch(Settings(m=24, kappa=3, n=5, seed_size=2, constants=0.5), stores.NOMINAL)
    for i, (core, extra) in enumerate((("?a P40 ?x . ?b P50 3", "?a P49 ?y"), ("?a P40 ?x . ?b P50 3", "?b P48 ?x"), ("?a P49 ?x . ?b P50 ?x", "?b P48 ?y . ?a P47 ?y"), ("?a P50 ?a . ?a P49 ?y", "?a P48 ?y"), ("?a P50 40000 . ?a P49 05", "?a P48 ?y"))):
        batch.append(PatternQuery.of(f"X{i}", f"{core} . {extra}"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{tmp_path}/orders.parquet/*.parquet' WHERE o_orderkey IS NOT NULL")
    want = dict(con.execute(batch_sql(batch)).fetchall())
    store = stores.experiment_store(spark, str(tmp_path))
    assert store.unique and len(store.ranges.ids) > 5 and sum(want.values()) > 1000
    stats = store.statistics([p for q in batch for p in q.patterns])
    assert all(walkable(plan := optimize_batch(batch, stats, s), SYNTHETIC) for s in MAIN) and program(plan, stats).rounds > 2
    for kind in ("predicate", "triple", "property"):
        store.packed(kind)
        for s in MAIN:
            spark.sparkContext.setJobGroup(f"{kind}/{s}", s)
            try:
                assert batch_counts(spark, str(tmp_path), batch, s, kind) == want, (kind, s)
            finally:
                spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
            assert len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"{kind}/{s}")) <= 12  # stages that AQE submits


def test_measures_of_a_walk(spark, monkeypatch, tmp_path):
    from patternshare.experiments import walk_strategy
    from patternshare.sources import store as stores

    monkeypatch.setattr(stores, "RANGE_ROWS", 700)
    spark.createDataFrame([(k,) for k in range(700)], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    batch, _ = make_batch(Settings(m=10, kappa=2, n=5, seed_size=2, unshared=0.0), stores.NOMINAL)
    store = stores.experiment_store(spark, str(tmp_path))
    stats = store.statistics([p for q in batch for p in q.patterns])
    alone, shared = (walk_strategy(batch, s, store, "predicate", stats) for s in ("independent", "structure_only"))
    assert alone.answers == shared.answers and shared.answer_rows > 0 and shared.n_queries < 10
    assert alone.distribute_s == alone.core_rows == 0 < alone.core_s + alone.exec_s and shared.core_rows > 0
    assert 0 < shared.distribute_s < shared.exec_s and 0 < shared.core_s < shared.exec_s
    needed = {p.p.lex for q in batch for p in q.patterns}
    assert alone.rows_scanned >= sum(store.sizes[p] for p in needed) and alone.rows_shuffled > 0 and alone.bytes_shuffled > 0


def test_repeated_order_keys_are_not_walked(spark, tmp_path):
    from patternshare.experiments import batch_counts
    from patternshare.sources.store import experiment_store

    spark.createDataFrame([(k // 2,) for k in range(300)], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    store = experiment_store(spark, str(tmp_path))
    q = PatternQuery.of("q", "?s P50 ?x . ?s P49 ?y")
    n = dict(store.triples().where("p in ('P49', 'P50')").groupBy("s", "p").count().groupBy("s").pivot("p").sum("count").selectExpr("'q'", "sum(P49 * P50)").collect())
    assert not store.unique and batch_counts(spark, str(tmp_path), [q], "independent", "triple") == n


def test_keys_of_ranges_are_dealt_by_number(spark, monkeypatch, tmp_path):
    """Few bytes make much work, so that tasks put together by bytes leave cores idle; a walk's task takes several ranges."""
    import glob

    from patternshare.operators.walk import range_tasks
    from patternshare.sources import store as stores

    monkeypatch.setattr(stores, "RANGE_ROWS", 200)
    spark.createDataFrame([(k,) for k in range(1500)], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    store = stores.experiment_store(spark, str(tmp_path))
    store.packed("property")
    assert len(glob.glob(f"{store.path.removeprefix('file://')}/packed-property/part-*")) >= 4 < len(store.ranges.ids)
    assert [range_tasks(spark, n) for n in (1, 12, 55, 550)] == [1, 12, 16, 137]


@pytest.mark.parametrize("name", ["alpha_max", "alpha_min", "kappa", "seed_size"])
def test_a_sweep_is_one_walk(spark, name):
    """Both ends under all strategies go over the ranges together; answers are those of each batch by itself."""
    from patternshare.experiments import MAIN, SWEEP_ENDS, SWEEP_M, batch_counts, sweep_batch
    from patternshare.sources.store import experiment_store

    experiment_store(spark, D).packed("predicate")
    spark.sparkContext.setJobGroup(f"sweep/{name}", name)
    try:
        got = {(r["value"], r["strategy"]): r["answers"] for r in catalog.queries()[f"sweep_{name}"](spark, D).collect()}
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"sweep/{name}")) <= 18  # stages that AQE submits
    v = SWEEP_ENDS[name][1]
    assert len(got) == 6 and got[v, MAIN[2]] == sum(batch_counts(spark, D, sweep_batch(name, v, SWEEP_M), MAIN[0]).values()) > 0
