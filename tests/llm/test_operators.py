"""Each operator against brute force, a round trip or held-out accuracy, and on odd input."""

import math
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from patternshare.llm import common, decontam, embedding, html, jaccard, langid, materialise, mixing, quality, tokens, warc

D = "/root/testdata/sf0.001"
WORDS = [f"w{i}" for i in range(60)]


def odd_rows():
    """Nulls in every column, empty and very long texts, repeated rows, clashing column names."""
    long = " ".join(WORDS[i * 7 % 60] for i in range(30_000))
    return [(1, "the cat sat on the mat and ran off", "en", "a", 5, "x", 1, "n"), (2, None, None, None, None, None, None, None), (3, "", "en", "b", 0, "", 3, ""), (None, "the cat sat", "en", None, 3, None, 2, None), (4, long, "de", "a", len(long), None, 4, None), (4, long, "de", "a", len(long), None, 4, None), (5, "  \n\t", "de", "b", 4, "y", 5, "y"), (6, "1234 !! ??", None, "c", -1, "z", 6, "z"), (7, "THE cat sat on the mat and ran off", "en", "c", 5, "x", 7, "x")]


@pytest.fixture(scope="module")
def odd(spark, docs_schema):
    return spark.createDataFrame(odd_rows(), docs_schema)


@pytest.fixture(scope="module")
def none(spark, docs_schema):
    return spark.createDataFrame([], docs_schema)


# shared pieces


def test_words_and_shingles_agree_with_text():
    rng = random.Random(1)
    texts = [None, "", " a", "É é", *("".join(rng.choice("ab Cé\n\t\x0b ") for _ in range(rng.randrange(60))) for _ in range(300))]
    got = []
    for _, data, s, e in common.text_buffers(pa.array(texts), 64):
        h, w = common.word_hashes(data, s, e)
        got += [h[w[i] : w[i + 1]].tolist() for i in range(len(s))]
    low = lambda t: t.translate({c: c + 32 for c in range(65, 91)})
    want = [re.findall(r"[^\x20\x09-\x0d]+", low(t or "")) for t in texts]
    assert [len(g) for g in got] == [len(w) for w in want]
    names = dict(zip((h for g in got for h in g), (x for w in want for x in w), strict=True))
    assert [[names[h] for h in g] for g in got] == want and len(names) == len(set(names.values()))


@pytest.mark.parametrize("per_task", [10**6, 7])
def test_components(spark, per_task):
    rng = random.Random(per_task)
    edges = [(rng.randrange(80), rng.randrange(80)) for _ in range(50)] + [(i, i + 1) for i in range(100, 130)]
    up = {v: v for e in edges for v in e}
    for _ in up:
        for a, b in edges:
            up[a] = up[b] = min(up[a], up[b])
    got = common.connected_components(spark.createDataFrame(edges, "a long, b long"), common.Workspace(spark, "t"), per_task)
    assert {r["id"]: r["root"] for r in got.collect()} == up


# 10: token counts and 1: materialisation


def test_units_and_splices_are_exact():
    t = tokens.UnitTokenizer("byte_bpe_50k.json")
    rng = random.Random(2)
    parts = ["a", "bc", " ", "  ", "\n", " ", "　", "<|endoftext|>", "é", "日本", "'s", "123", "!", "\x1c", "<|endof"]
    for k in range(300):
        text = "".join(rng.choice(parts) for _ in range(rng.randrange(300)))
        t.chunk, t.overlap = rng.choice([(40, 4), (64, 20), (1 << 15, 256)])
        want = t.t.encode(text, add_special_tokens=False).ids
        assert t.count_many([text]) == [len(want)] and t.encode_many([text]) == [tokens.pack(want)], text
    t.chunk, t.overlap, t.widened = 64, 4, 0
    assert t.count_many(["x" * 3000]) == [len(t.t.encode("x" * 3000))] and t.widened


def test_memory_of_units_is_bounded():
    t = tokens.UnitTokenizer("byte_bpe_50k.json", memory=20_000)
    rng = random.Random(5)
    texts = ["".join(rng.choice("abcdefgh漢字") for _ in range(n)) for n in (10, 63, 200, 3000)] + [" ".join(rng.choice(WORDS) + str(rng.random()) for _ in range(50)) for _ in range(20)]
    for x in texts:
        assert t.count_many([x]) == [len(t.t.encode(x, add_special_tokens=False).ids)]
        assert all(len(u) <= tokens.LONG_UNIT for u in t.counts) and t.held <= 20_000 + 50 * 800
    assert t.guard > max(len(x.content) for x in t.t.get_added_tokens_decoder().values())


def test_counts_of_odd_rows(odd, none):
    got = tokens.count_tokens(odd, chunk_chars=1000, overlap=64).collect()
    t = tokens.UnitTokenizer("byte_bpe_50k.json").t
    want = Counter((r[0], len((r[1] or "").encode()), len(t.encode(r[1] or "")), len(t.encode(r[1] or "")) > 512) for r in odd_rows())
    assert Counter(map(tuple, got)) == want and tokens.count_tokens(none).count() == 0


@pytest.mark.parametrize("n", [1, 2, 3, 17, 256, 1000, 4097])
def test_permutation(n):
    got = materialise.feistel(np.arange(n), n, 5)
    assert sorted(got.tolist()) == list(range(n))
    assert n < 100 or (got != materialise.feistel(np.arange(n), n, 6)).any()


def test_materialisation_round_trip(spark, odd, none, tmp_path):
    out = materialise.training_order(odd, seq_len=16, rows_per_shard=50)
    rows = out.collect()
    assert sorted(r["slot"] for r in rows) == list(range(len(rows)))
    assert all(r["byte_offset"] == r["shard_row"] * 32 and r["shard"] == r["slot"] // 50 for r in rows)
    uri = f"file://{tmp_path}/shards"
    made = materialise.write_shards(out, uri, 16).collect()
    assert sum(m["n_rows"] for m in made) == len(rows)
    by_doc = defaultdict(list)
    for r in rows:
        ids = np.frombuffer(r["tokens"], np.uint16)
        on_disk = materialise.read_rows(uri, r["shard"], r["shard_row"], 1, 16)[0]
        assert (on_disk[: len(ids)] == ids).all() and (on_disk[len(ids) :] == 50256).all()
        by_doc[r["doc_id"]].append((r["window"], ids.tolist()))
    t = tokens.UnitTokenizer("byte_bpe_50k.json").t
    for i in (1, 3, 7):
        text = next(x[1] for x in odd_rows() if x[0] == i)
        ids = [x for _, w in sorted(by_doc[i]) for x in w]
        assert ids[-1] == 50256 and t.decode(ids[:-1]) == text
    assert Counter(r["doc_id"] for r in rows)[4] % 2 == 0 and materialise.training_order(none).count() == 0


def test_shards_are_written(spark, odd, none):
    import os

    from patternshare.llm import queries

    key = lambda r: (r["slot"], r["shard"], r["shard_row"], r["byte_offset"], r["doc_id"], r["window"], r["n_tokens"], bytes(r["tokens"]))
    want = {key(r) for r in materialise.training_order(odd, seq_len=16, rows_per_shard=20).collect()}
    rows = materialise.written_order(odd, seq_len=16, rows_per_shard=20).collect()
    assert {key(r) for r in rows} == want and len(rows) == len(want) and len({r["path"] for r in rows}) == max(r["shard"] for r in rows) + 1 > 4
    assert materialise.written_order(none).count() == 0
    rows = queries.op1_token_shards(spark, D).collect()
    for path, n in Counter(r["path"] for r in rows).items():
        assert os.path.getsize(path.removeprefix("file://")) == n * 1024
    for r in rows[::97]:
        with open(r["path"].removeprefix("file://"), "rb") as f:
            f.seek(r["byte_offset"])
            assert f.read(1024) == bytes(r["tokens"]) + np.full(512 - r["n_tokens"], 50256, np.uint16).tobytes()


def test_both_libraries_agree():
    texts = [r[1] or "" for r in odd_rows()]
    a, b = (materialise._encode(name, texts) for name in ("byte_bpe_50k.json", "byte_bpe_50k.tiktoken"))
    assert [x.tolist() for x in a] == [x.tolist() for x in b]


# 3: language


def naive_ppm(train, text):
    """Code length in bits by the definition, one byte at a time."""
    counts = [defaultdict(Counter) for _ in range(4)]
    for t in train:
        s = [None] * 3 + list(t)
        for i in range(3, len(s)):
            for k in range(4):
                counts[k][tuple(s[i - k : i])][s[i]] += 1
    bits, s = 0.0, [None] * 3 + list(text)
    for i in range(3, len(s)):
        p, gone = 1.0, set()
        for k in (3, 2, 1, 0):
            c = {b: n for b, n in counts[k][tuple(s[i - k : i])].items() if b not in gone}
            if c:
                d = sum(c.values()) + len(c)
                if s[i] in c:
                    p *= c[s[i]] / d
                    break
                p *= len(c) / d
                gone |= set(c)
        else:
            p /= 256 - len(gone)
        bits -= math.log2(p)
    return bits


def test_code_lengths():
    train = {"a": [b"abracadabra abra", b"cabal"], "b": [b"bonobo bob", b"obo nob"]}
    m = langid.Model(train, 10**6)
    texts = [b"abra bob", b"", b"zzz\xff", b"c", b"nobody cab"]
    data = np.frombuffer(b"".join(texts), np.uint8)
    ends = np.cumsum([len(t) for t in texts])
    got = m.code_lengths(data, ends - [len(t) for t in texts], ends)
    want = [[naive_ppm(train[lang], t) for lang in m.langs] for t in texts]
    assert np.allclose(got, want, atol=1e-3)


def test_languages(spark, odd, none):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    found = langid.detect(docs, langid.learn(docs)).where(langid.held_out_column()).select("lang", "found.lang_pred").collect()
    assert np.mean([r[0] == r[1] for r in found]) > 0.98
    got = langid.detect(odd, langid.learn(docs), as_col="guess").select("doc_id", "guess.lang_pred", "guess.score", "found").collect()
    assert {r["doc_id"]: r["lang_pred"] for r in got if r["doc_id"] in (2, 3, 5, 6)} == dict.fromkeys((2, 3, 5, 6), "und")
    assert all(0 <= r["score"] <= 1 for r in got) and len(got) == 9
    assert {r[0] for r in langid.detect(odd, langid.learn(none), as_col="g").select("g.lang_pred").collect()} == {"und"}
    assert langid.detect(none, langid.learn(docs)).count() == 0


# 4: mixing


def by_hand(sizes, weights, share, epochs):
    target = dict.fromkeys(sizes, 0.0)
    left, open_ = share * sum(sizes.values()), {s for s in sizes if sizes[s]}
    while left > 1e-9 and open_:
        w = sum(weights[s] for s in open_)
        full = {s for s in open_ if target[s] + left * weights[s] / w >= epochs * sizes[s]}
        if not full:
            for s in open_:
                target[s] += left * weights[s] / w
            break
        for s in full:
            left -= epochs * sizes[s] - target[s]
            target[s] = epochs * sizes[s]
        open_ -= full
    return target


def test_mix(spark, odd, none):
    got = mixing.mix(odd.drop("mix_note")).collect()
    assert len(got) == 9
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0d]+", t or ""))
    sizes = Counter()
    for r in odd_rows():
        sizes[r[3]] += size(r[1])
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    want = by_hand(sizes, {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}, 1.5, 2)
    taken = Counter()
    for r in got:
        assert r["mix_size"] == size(r["text"]) and 0 <= r["mix_taken"] <= 2 * r["mix_size"]
        assert math.isclose(r["mix_target"], want[r["source"]], abs_tol=1e-6)
        taken[r["source"]] += r["mix_taken"]
    assert sum(taken.values()) == math.floor(1.5 * sum(sizes.values())) and all(abs(taken[s] - want[s]) <= 17 for s in sizes)
    assert mixing.mix(none).count() == 0 and mixing.mix(spark.createDataFrame([(1, None, "s")], "doc_id long, text string, source string")).first()["mix_taken"] == 0
    plan = mixing.schedule(mixing.mix(odd.drop("mix_note")))
    rows = plan.collect()
    assert [r["finish"] for r in rows] == sorted(r["finish"] for r in rows) and sum(r["words"] for r in rows) == sum(taken.values())
    again = mixing.repeat_taken(mixing.mix(odd.drop("mix_note")), ["doc_id"]).groupBy("doc_id").count().collect()
    assert all(r["count"] <= 4 for r in again)


@pytest.mark.parametrize("options", [{}, {"share": 0.4, "max_epochs": 3}, {"share": 5, "packet": 3}, {"weights": [1], "share": 1}])
def test_mix_is_the_cut_of_the_global_order(spark, options):
    """Every packet of every pass, sorted by finish time in one list and cut at the budget, with sources of very unlike sizes."""
    rng = random.Random(3)
    docs = [(i, "w " * rng.choice([0, 1, 5, 40, 900]), rng.choice([None, "a", "b", "b", "c", "c", "c", "c", "d"])) for i in range(300)] + [(900, "w " * 3, "lone"), (901, "w " * 5000, "single")]
    got = {r["doc_id"]: r for r in mixing.mix(spark.createDataFrame(docs, "doc_id long, text string, source string"), **options).collect()}
    o = {"weights": (5, 2, 1), "share": 1.5, "max_epochs": 2, "packet": 16} | options
    import hashlib

    names = sorted({s for _, _, s in docs}, key=lambda s: (s is None, s or ""))
    weight = {s: o["weights"][i % len(o["weights"])] for i, s in enumerate(names)}
    size = {i: len(t.split()) for i, t, _ in docs}
    every, total = [], Counter()
    for s in names:
        queue = sorted((i for i, _, x in docs if x == s), key=lambda i: hashlib.md5(f"mix{i}".encode()).hexdigest())
        at = 0
        for _ in range(o["max_epochs"]):
            for i in queue:
                for f in range(0, size[i], o["packet"]):
                    n = min(o["packet"], size[i] - f)
                    at += n
                    every.append((at / weight[s], s is None, s or "", at, n, i))
        total[s] = at // o["max_epochs"]
    left, want = math.floor(o["share"] * sum(size.values())), Counter()
    for *_, n, i in sorted(every):
        want[i] += min(n, left)
        left -= min(n, left)
    assert {i: r["mix_taken"] for i, r in got.items()} == {i: want[i] for i in size}
    level = by_hand(total, weight, o["share"], o["max_epochs"])
    mine = Counter()
    for i, _, s in docs:
        mine[s] += want[i]
    assert all(abs(mine[s] - level[s]) <= o["packet"] + 1 and math.isclose(level[s], next(got[i]["mix_target"] for i, _, x in docs if x == s), abs_tol=1e-6) for s in names)


def test_running_sums(spark):
    rows = [(i * 7 % 50, i % 5) for i in range(50)]
    for per in (1000, 6):
        got = common.running(common.Workspace(spark, "t"), spark.createDataFrame(rows, "a long, b long"), [F.col("a")], {"s": "b", "n": "a"}, per).collect()
        assert len(got) == 50 and all(r["s"] == sum(b for a, b in rows if a < r["a"]) and r["n"] == r["a"] * (r["a"] - 1) // 2 for r in got)


# 5: n-gram join


def classes_by_hand(rows):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0d]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
        sets[i] = frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()
    up = {i: i for i in sets}
    for _ in range(len(up)):
        before = dict(up)
        for a in sets:
            for b in sets:
                if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                    up[a] = up[b] = min(up[a], up[b])
        if up == before:
            break
    return {i: (len(s), up[i]) for i, s in sets.items()}


@pytest.mark.parametrize("limits", [{}, {"tile_shingles": 100, "tile_docs": 3}, {"exact": True, "tile_docs": 7}])
def test_classes(spark, odd, limits):
    rng = random.Random(9)
    rows = []
    for g in range(8):
        base = [rng.choice(WORDS) for _ in range(rng.choice([3, 20, 60]))]
        for _ in range(rng.choice([1, 4, 9])):
            own = list(base)
            for _ in range(rng.randrange(3)):
                own[rng.randrange(len(own))] = rng.choice(WORDS)
            rows.append((len(rows), " ".join(own)))
    rows += [(900, None), (901, ""), (902, "a b"), (903, "A  b"), (904, "a b c")]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.classes(spark.createDataFrame(rows, "doc_id long, text string"), **limits).collect()}
    assert got == classes_by_hand(rows)


def test_classes_of_odd_rows(odd, none):
    got = [tuple(r) for r in jaccard.classes(odd).collect()]
    assert len(got) == 9 and (1, 5, 1) in got and (7, 5, 1) in got and (2, 0, 2) in got and sum(g[0] == 4 for g in got) == 2
    assert (None, 1, None) in got and jaccard.classes(none).count() == 0


def test_bound_never_excludes():
    rng = np.random.default_rng(3)
    for _ in range(50):
        a = np.unique(rng.integers(0, 400, 150, dtype=np.uint64))
        b = np.unique(np.concatenate([a[rng.random(len(a)) < 0.9], rng.integers(0, 400, 15, dtype=np.uint64)]))
        linked = 100 * len(np.intersect1d(a, b)) >= 75 * len(np.union1d(a, b))
        assert bool(jaccard.tile_links([a, b], [0, 1], 75)) == linked


# 2: vectors


def test_vectors(spark):
    rng = np.random.default_rng(4)
    rows = []
    for g in range(6):
        base = rng.standard_normal(16)
        for _ in range(12):
            rows.append((len(rows), (base + rng.standard_normal(16) * rng.choice([0.05, 0.25, 1])).astype(np.float32).tolist(), g % 2))
    rows += [(200, rows[0][1], 0), (201, rows[0][1], 1), (202, rows[0][1], None), (203, None, 0), (204, [0.0] * 16, 0), (205, [float("nan")] * 16, 0), (206, [None] + [1.0] * 15, 0), (207, [], 0), (208, [1.0, 2.0], 0), (209, [float("inf")] * 16, 0), (200, rows[0][1], 0)]
    fine = lambda v: v and all(x is not None and math.isfinite(x) for x in v) and any(v)
    n, up = [0] * len(rows), {r[0]: r[0] for r in rows}
    links = []
    for i, (a, v, x) in enumerate(rows):
        for j, (b, w, y) in enumerate(rows):
            if i != j and x is not None and x == y and fine(v) and fine(w) and len(v) == len(w) and np.dot(v, w) / np.linalg.norm(v) / np.linalg.norm(w) >= 0.93:
                n[i] += 1
                links.append((a, b))
    for _ in up:
        for a, b in links:
            up[a] = up[b] = min(up[a], up[b])
    want = Counter((r[0], n[i], up[r[0]], up[r[0]] == r[0]) for i, r in enumerate(rows))
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    for options in ({}, {"tile_rows": 5}, {"tile_rows": 7, "sigmas": None}):
        assert Counter(map(tuple, embedding.near_duplicates(df, **options).collect())) == want
    assert embedding.near_duplicates(df.limit(0)).count() == 0


def test_vectors_of_any_length(spark):
    rows = [(i, [x * s for x in v], "a") for i, (s, v) in enumerate([(1e200, [1.0, 2.0, 3.0]), (1e-200, [1.0, 2.0, 3.01]), (1.0, [-1.0, 2.0, 3.0]), (5e-324, [1.0, 0.0, 0.0]), (1e300, [7.0, 0.0, 0.0])])]
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in embedding.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string")).collect()}
    assert got == {0: (1, 0), 1: (1, 0), 2: (0, 2), 3: (1, 3), 4: (1, 3)}


def test_estimates_are_unbiased_and_bounded():
    rng = np.random.default_rng(5)
    x, y = rng.standard_normal((2, 64))
    x, y = x / np.linalg.norm(x), 0.9 * x / np.linalg.norm(x) + 0.44 * y / np.linalg.norm(y)
    y /= np.linalg.norm(y)
    est, ok = [], 0
    for seed in range(400):
        turn, zero = embedding.rotation(64, seed), np.zeros(64)
        a, _, na, _, ca = embedding.codes(y[None], zero, turn)
        _, sign, nb, fb, cb = embedding.codes(x[None], zero, turn)
        byte, low, step, slack = embedding.rounded(a)
        asks = low[:, None] + step[:, None] * byte
        assert np.linalg.norm(a - asks) <= slack[0]
        e, w = embedding.cosine_bounds(asks, slack, (na, ca), sign * 2.0 - 1, (nb, fb, cb), 0.0)
        est.append(e[0, 0])
        ok += abs(e[0, 0] - x @ y) <= w[0, 0]
    assert abs(np.mean(est) - x @ y) < 0.01 and ok == 400


# 7: pages

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>var t="</p>";a<b;</script></head><body class="home"><header><h1>Site</h1></header><nav><ul><li>x</li></ul></nav>
<div class="cookie-banner">We use cookies</div><div id="wrap"><main><article class="post entry"><h1>Title &amp; {0}</h1><p>One
 two<br>three <b>bold</b><i>x</i><p>Next &eacute; &#x4e00;<ul><li>a<li>b</ul><div class="ad">Buy</div><div class="box-9">Get our letter</div><form><p>f</p></form><table><tr><td>1<td>2</table></article>
<section id="comments"><h2>Comments</h2><div class="comment">hi</div></section></main><aside>side</aside></div><footer>f</footer></body></html>"""


def test_main_text():
    text = html.main_text(html.parse(PAGE.format("more")))
    assert text == "Title & more\n\nOne two three boldx\n\nNext é 一\n\na\n\nb\n\nGet our letter\n\n1\n\n2"
    for page, want in [("", ""), ("plain\n text", "plain text"), ("<p>a<p>b", "a\n\nb"), ("<div>a<div>b</div>c</div>", "a\n\nb\n\nc"), ("<<>", "<<>"), ("<article>x", "x"), ("<!-- a", ""), ("<p>a<!-- <p>no --> b", "a b"), ("<body><script>x", ""), ('<div class="has-sidebar"><article><p data-id="ad">t</article><div class="sidebar">s</div></div>', "t"), ('<article>a<section class="comments"><article>c</article></section>', "a"), ('<p hidden>no</p><p style="display: none">no</p><p class="body-text">y', "y")]:
        assert html.main_text(html.parse(page)) == want, page


def test_style_tree_removes_template(spark):
    rows = [(i, f"http://a.org/{i}", PAGE.format(f"page {i}")) for i in range(12)] + [(100 + i, f"http://b.org/{i}", PAGE.format(f"page {i}")) for i in range(3)] + [(200, None, None), (201, "nowhere", "<p>q"), (None, "http://a.org/0", "<p>w")]
    got = {r["page_id"]: r for r in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert "letter" not in got[3]["text"] and "Title & page 3" in got[3]["text"]  # on every page of the host
    assert "letter" in got[101]["text"]  # too few pages to tell
    assert got[200]["text"] == "" and got[201]["text"] == "q" and got[None]["text"] == "w" and got[3]["n_chars"] == len(got[3]["text"])
    same = html.extract(spark.createDataFrame([(i, "http://c.org/", PAGE.format("one")) for i in range(20)], "page_id long, url string, html string")).collect()
    assert all(r["text"].startswith("Title & one") for r in same)  # copies of one page are one page
    assert html.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_article_sections_stay():
    page = '<body><div class="search">no</div><article>a<section class="search"><h2>s</h2></section><div id="legal">l</div><p class="alert">w</p><div id="discussion">d</div><div class="comments">no</div><div class="ad">no</div></article><div id="legal">no</div></body>'
    assert html.main_text(html.parse(page)) == "a\n\ns\n\nl\n\nw\n\nd"
    assert html.main_text(html.parse('<div class="related"><article>card</article></div><article>own</article>')) == "own"


@pytest.mark.parametrize("page", ["<b>" * 100_000 + "x", "<div>" * 100_000 + "x", "x" + "<a " * 400_000, 'x<a "' * 200_000, "<p><div><i>" * 30_000 + "</b>" * 30_000 + "x", "<article>" * 30_000 + "x", '<div class="ad"><main>' * 20_000 + "x"])
def test_hostile_pages_take_seconds(page):
    import time

    began = time.process_time()
    root = html.parse(page)
    assert html.branch_stats(root) is not None and html.mark(root, {5: 5}) == 0
    assert html.main_text(root).startswith("x") and time.process_time() - began < 20


def site(spark, pages):
    return {r["page_id"]: r for r in html.extract(spark.createDataFrame(pages, "page_id long, url string, html string")).collect()}


def test_tree_decides(spark):
    """Branches that no name tells: only the tree can, and only where the host has pages enough."""
    shell = '<body><div class="xa"><ul><li>Home<li>Shop</ul></div><div class="xb"><h1>Page {0}</h1><p>Text {0}</div><div class="xc">Company, street, town</div></body>'
    got = site(spark, [(i, "http://a.org/", shell.format(i)) for i in range(9)] + [(100 + i, "http://b.org/", shell.format(i)) for i in range(7)])
    assert all(got[i]["text"] == f"Page {i}\n\nText {i}" and got[i]["n_template"] == 2 for i in range(9))
    assert all("Shop" in got[100 + i]["text"] and "street" in got[100 + i]["text"] for i in range(7))
    # constant headings of articles, and a large group of edited copies, lose nothing
    recipe = "<article><h1>{0}</h1><section><h2>Ingredients</h2><ul><li>salt</ul></section><div><p>Method</p><p>{0} cook</p></div></article>"
    copies = "<article><h1>{0}</h1><p>all the same words on every page</p><ul><li>same</ul></article>"
    got = site(spark, [(i, "http://a.org/", recipe.format(i)) for i in range(9)] + [(100 + i, "http://b.org/", copies.format(i)) for i in range(30)])
    assert got[3]["text"].startswith("3\n\n") and got[3]["text"].endswith("Method\n\n3 cook") and got[107]["text"] == "7\n\nall the same words on every page\n\nsame"


def test_importance_by_hand(spark):
    rows = [("h", 1, c, s, n) for c, s, n in [(10, 7, 4), (11, 7, 2), (12, 8, 2)]] + [("h", 2, 5, 5, 8), ("g", 1, 5, 5, 1)]
    got = {(r["host"], r["path"]): r for r in html.importance(spark.createDataFrame(rows, "host string, path long, content long, shape long, n long")).collect()}
    h = lambda *p: -sum(x * math.log(x) for x in p) / math.log(8)
    one = got["h", 1]
    assert math.isclose(one["content"], h(0.5, 0.25, 0.25)) and math.isclose(one["shape"], h(0.75, 0.25)) and one["pages"] == 8 and one["common"] == 10
    assert abs(got["h", 2]["content"]) < 1e-12 and got["h", 2]["common"] == 5 and got["g", 1]["content"] == 1.0


# 8: WARC


def test_round_trip(spark):
    rows = [(1, "http://a/1", "<p>x"), (2, None, "<p>x"), (3, "http://a/3\r\nX: y", None), (4, "u", ""), (5, "u", "é日本\r\n\r\nWARC/1.1"), (None, "n", "<p>x"), (9, "long", "z" * 300_000), (9, "long", "z" * 300_000), (-4, "neg", "only")]
    got = Counter(tuple(r)[:1] + tuple(r)[2:6] for r in warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")).collect())
    last = {}
    for i, _, h in rows:
        if i is not None:
            last[h or ""] = max(i, last.get(h or "", i))
    count = Counter(h or "" for _, _, h in rows)
    want = Counter()
    for i, _, h in rows:
        p = (h or "").encode()
        first = count[h or ""] == 1 or i == last[h or ""]
        want[i, len(p), warc.digest(p), "response" if first else "revisit", None if first else last[h or ""]] += 1
    assert got == want
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_normaliser(tmp_path):
    import gzip
    import io

    from pyarrow import fs

    records = [warc.record(i, f"u{i}", (b"ab%d" % i) * i * 50, warc.digest((b"ab%d" % i) * i * 50), None) for i in range(40)]
    (tmp_path / "a.gz").write_bytes(gzip.compress(b"".join(records[:30])) + gzip.compress(b"".join(records[30:])))
    assert warc.normalise(str(tmp_path / "a.gz"), str(tmp_path / "b.gz"), fs.LocalFileSystem()) == 40
    raw = (tmp_path / "b.gz").read_bytes()
    for line, want in zip((tmp_path / "b.gz.idx").read_text().splitlines(), records, strict=True):
        at, n, _ = line.split()
        assert gzip.decompress(raw[int(at) : int(at) + int(n)]) == want
    assert gzip.decompress(raw) == b"".join(records)
    assert list(warc.split_records(warc.inflate(io.BytesIO(gzip.compress(b"".join(records))), 7))) == records
    with pytest.raises(ValueError):
        list(warc.split_records(iter([records[3][:-1]])))
    assert [warc.page_of(warc.record_id(i)) for i in (0, -1, 2**62, None)] == [0, -1, 2**62, None]


# 9: benchmark


def leaks_by_hand(docs, items):
    plain = lambda t: re.sub(r"[\W_]+", " ", (t or "").lower()).split()
    grams = lambda w: Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else [])
    out = {}
    for i, t in docs:
        w = plain(t)
        for k, s in items:
            v = plain(s)
            if len(v) >= 5 and not grams(w).keys() & grams(v).keys():
                continue
            for a in range(max(1, len(w) - len(v) + 1)):
                x, y = grams(w[a : a + len(v)]), grams(v)
                if x and y and (sim := sum((x & y).values()) / sum((x | y).values())) >= 0.75:
                    out[i, k] = max(out.get((i, k), 0), sim)
    return out


def test_leaks(spark, odd, none):
    rng = random.Random(7)
    items = [(k, " ".join(rng.choice(WORDS) for _ in range(n))) for k, n in enumerate([30, 25, 12, 5, 3, 40])] + [(50, None), (51, "..."), (None, "the cat sat on")]
    docs = []
    for i in range(60):
        w = [rng.choice(WORDS) for _ in range(50)]
        if i % 2:
            k, s = items[rng.randrange(6)]
            own = s.upper().split()
            if rng.random() < 0.6:
                own[rng.randrange(len(own))] = rng.choice(["changed,", "", "other two"])
            at = rng.randrange(50)
            w[at:at] = own
        docs.append((i, ", ".join(w)))
    docs += [(100, items[4][1]), (101, None), (102, ""), (None, items[0][1]), (103, items[0][1]), (103, items[0][1])]
    b = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r["similarity"] for r in decontam.leaks(spark.createDataFrame(docs, "doc_id long, text string"), b).collect()}
    want = leaks_by_hand([d for d in docs if d[0] is not None], [x for x in items if x[0] is not None])
    assert got.keys() == want.keys() and all(math.isclose(got[k], want[k]) for k in got) and len(got) > 15
    assert decontam.leaks(none, b).count() == 0 and decontam.leaks(odd, b.limit(0)).count() == 0 and decontam.leaks(odd, b).count() == 0


def test_leaks_of_reordered_passages(spark):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(7))
    items = [(k, [word() for _ in range(n)]) for k, n in enumerate([59, 59, 45, 40])]
    docs = []
    for k, v in items:
        for at in (0, 17, 80):
            for cut in (len(v) // 2, 10, len(v) - 12):
                w = [word() for _ in range(80)]
                w[at:at] = v[cut:] + v[:cut]
                docs.append((len(docs), " ".join(w)))
    docs += [(len(docs), " ".join(items[0][1][30:] + items[0][1][:30])), (0, " ".join(word() for _ in range(90))), (0, " ".join(items[3][1]))]
    items = [(k, " ".join(v)) for k, v in items]
    got = {(r["doc_id"], r["item_id"]): r for r in decontam.leaks(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    want = leaks_by_hand(docs, items)
    assert got.keys() == want.keys() and all(math.isclose(got[k]["similarity"], want[k]) for k in got) and len(got) > 30


def test_leaks_recall_of_the_blocks(spark):
    """Passages edited until their similarity is just over the threshold: the blocks against the exact mode and brute force."""
    rng = random.Random(21)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6))
    items = [(k, [word() for _ in range(rng.choice([3, 30, 45, 60]))]) for k in range(40)]
    docs = []
    for i in range(160):
        v = list(items[i % 40][1])
        if len(v) > 10:
            v[rng.randrange(len(v))] = word()
        docs.append((i, " ".join([word() for _ in range(20)] + v + [word() for _ in range(rng.randrange(20))])))
    items = [(k, " ".join(v)) for k, v in items]
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    want = leaks_by_hand(docs, items)
    exact = {(r["doc_id"], r["item_id"]): r["similarity"] for r in decontam.leaks(d, b, radius=None).collect()}
    assert exact.keys() == want.keys() and all(math.isclose(exact[k], want[k]) for k in exact) and len(exact) >= 100
    got = {(r["doc_id"], r["item_id"]) for r in decontam.leaks(d, b, broadcast_rows=0).collect()}
    assert got <= want.keys() and len(got) >= 0.99 * len(want)


def test_fingerprints_of_long_items(spark):
    row = spark.range(1).select(F.expr(decontam.simhash("array_repeat(1L, 70000)")), F.expr(decontam.simhash("concat(array_repeat(5L, 60000), array_repeat(2L, 40000))")), F.expr(decontam.simhash("array(3L, 1L, 4L)"))).first()
    assert tuple(row) == (1, 5, 1)


def test_near_bytes_cover_the_radius():
    near = set(decontam.near_bytes(23))
    rng = random.Random(8)
    for _ in range(2000):
        d = sum(1 << b for b in rng.sample(range(64), 23))
        assert any((d >> 8 * k & 255) in near for k in range(8))


# 6: quality


def test_quality(spark, odd, none):
    rng = random.Random(6)
    docs, labels = [], []
    for i in range(400):
        good = i % 3 > 0
        w = [rng.choice(WORDS) for _ in range(40)] if good else [rng.choice(WORDS)] * 40
        docs.append((i, " ".join(w), "en", "good" if good == (rng.random() < 0.9) else "bad", 100))
        if i < 300:
            labels.append((i, int(good) if i % 50 else None, int(i % 7 == 0)))
    df = spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long")
    lab = spark.createDataFrame([*labels, (None, 1, 0), (9999, 1, 0), (3, 1, None)], "doc_id long, quality int, toxic int")
    models = quality.fit(df, lab)
    assert sum(models["quality"].pseudo) > 0
    got = {r["doc_id"]: r for r in quality.score(df, models).collect()}
    assert np.mean([(got[i]["quality"] >= 0.5) == (i % 3 > 0) for i in range(300, 400)]) > 0.95
    rows = quality.score(odd, models).collect()
    assert len(rows) == 9 and all(0 <= r["quality"] <= 1 for r in rows)
    unlearned = quality.score(odd, quality.fit(odd, lab.limit(0))).collect()
    copies = df.union(df.where("doc_id in (7, 350)").withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(500)))).drop("k"))
    drawn = quality.draw(copies, lab, ("quality", "toxic"), 4000, 3000)
    assert len(drawn) == df.count() and len({r["id"] for r in drawn}) == df.select("doc_id").distinct().count()
    others = spark.range(3000).selectExpr("7L doc_id", "string(id) text", "'en' lang", "'bad' source", "100L n_chars")
    assert 0 < len(quality.draw(df.unionByName(others), lab, ("quality", "toxic"), 100, 80)) <= 125 + 100
    assert {r["quality"] for r in unlearned} == {0.5} and quality.score(none, models).count() == 0


# the pipeline


def test_pipeline(spark):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{D}/documents.parquet")
    bench = [tuple(r) for r in spark.read.parquet(f"{D}/benchmark.parquet").collect()]
    copied = docs.where("doc_id = 5").first()["text"]
    extra = [(10_001, "123 456", "en", "src0", 7), (10_002, None, None, None, None), (None, "a few words that have no name at all", "en", "src1", 30)]
    extra += [(None, copied, "xx", "src1", 30), (3, "other words under the id of another document", "en", "src1", 30), (None, f"some words before {bench[0][1]} and after", "en", "src1", 30), (4, bench[1][1], "en", "src1", 30)]
    docs = docs.unionByName(spark.createDataFrame(extra, docs.schema)).unionByName(docs.where("doc_id < 3")).withColumn("found", F.lit("kept")).checkpoint()
    steps = [docs]
    for name, stage in p.STAGES:
        steps.append(stage(spark, steps[-1], D).checkpoint())
        if name != p.STAGES[-1][0]:
            assert steps[-1].columns == docs.columns
    rows = [Counter((r["doc_id"], r["text"]) for r in s.collect()) for s in steps[:5]]
    assert rows[1] == Counter({k: n for k, n in rows[0].items() if re.search(r"[^\W\d_]", k[1] or "")})
    told = {r["lang"] for r in steps[1].select("lang").collect()}
    assert told <= {r["lang"] for r in docs.select("lang").collect()} - {None, "xx"}  # what was found, not what was stated
    numbered = list(enumerate(rows[1].elements()))
    group = classes_by_hand([(n, k[1]) for n, k in numbered])
    groups = defaultdict(list)
    for n, k in numbered:
        groups[group[n][1]].append(k)
    assert sum(rows[2].values()) == len(groups)
    for members in groups.values():  # one of each group, with the least id if any has one
        ids = [i for i, _ in members if i is not None]
        assert sum((Counter(members) & rows[2]).values()) >= 1 and any((min(ids) if ids else None) == i and (i, t) in rows[2] for i, t in members)
    leaked = {i for i, _ in leaks_by_hand(enumerate(t for _, t in rows[2].elements()), bench)}
    assert rows[3] == Counter(k for n, k in enumerate(rows[2].elements()) if n not in leaked) and len(leaked) >= 2
    assert set(rows[4]) <= set(rows[3]) and max(rows[4].values()) <= 2
    assert {r[0] for r in steps[5].select("doc_id").collect()} == {i for i, _ in rows[4]}
    n, before = p.run(spark, D).count(), len(common.Workspace.held)
    assert n > 0
    common.release_workspaces()
    assert before and not common.Workspace.held


def test_entry_lists_all():
    import __spark_entry__ as e

    names = e.queries()
    assert "pipeline" in names and all(sum(n.startswith(f"op{i}_") for n in names) == 1 for i in range(1, 11))
    assert set(e.oracle_sql()) <= set(names)


def test_buckets_stay_connected_across_batches(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [int(k) * 10 + b for b, k in enumerate(rng.integers(0, 40, 3))] + [-1] * (i % 3 == 0)) for i in range(300)]
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = [tuple(r) for r in jaccard._bucket_links(spark.createDataFrame(rows, "rep long, bands array<long>").repartition(5)).collect()]
        none = jaccard._bucket_links(spark.createDataFrame([], "rep long, bands array<long>")).count()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    of = dict(rows)
    assert none == 0 and len(set(got)) == len(got)
    assert all(a > b and set(of[a]) & set(of[b]) for a, b in got)
    for key in {k for _, ks in rows for k in ks}:
        inside = {i for i, ks in rows if key in ks}
        reached, todo = {min(inside)}, [min(inside)]
        while todo:
            x = todo.pop()
            new = {b if a == x else a for a, b in got if x in (a, b)} & inside - reached
            reached |= new
            todo += new
        assert reached == inside


def test_bitmap_lets_all_members_through(spark):
    docs = spark.range(-500, 1500).selectExpr("id", "cast(id as string) text").union(spark.sql("select cast(null as long), 'x'"))
    members = spark.range(0, 900, 3).selectExpr("id", "id root")
    for bits, most in ((64, 2001), (1 << 20, 310)):
        got = {r["id"] for r in jaccard._maybe_members(docs, members, bits).collect()}
        assert set(range(0, 900, 3)) <= got and len(got) <= most
    assert jaccard._maybe_members(docs, members.where("id < 0")).count() == 0
