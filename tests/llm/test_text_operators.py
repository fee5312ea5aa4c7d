"""The text operators against brute force, on small tables with odd rows."""

import hashlib
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from dirloc.llm import common, compression_quality, language, mixing, nearest, packing, quality_rules, simhash, substrings, token_store, tokens, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_words string, kept int, row int, at int"


def words(t):
    return (t or "").encode().split()


def made(seed=0, n=60):
    """Copies, near copies, shared passages, repeats, nulls, blanks, repeated ids, clashing columns."""
    rng = np.random.default_rng(seed)
    vocabulary = [f"w{i}" for i in range(400)] + ["été", "naïve.", "X!", "#tag", "a\x0bb"]
    text = lambda k: " ".join(rng.choice(vocabulary, k))
    passage = text(70)
    texts = [None, "", " \n\t ", "one", "two words", "A a A a A a A a A a A a A a A a", "line\nline\n\nline", text(5000)]
    while len(texts) < n:
        kind = rng.integers(6)
        t = text(int(rng.integers(3, 160)))
        if kind == 0 and len(texts) > 9:
            t = texts[int(rng.integers(7, len(texts)))]
        elif kind == 1 and len(texts) > 9:
            t = texts[int(rng.integers(7, len(texts)))] + " tail"
        elif kind == 2:
            t = f"{t}\n{passage}  {text(20)}"
        texts.append(t)
    rows = [(i, t, ["en", "de", None][i % 3], ["b", "a", None, "é"][i % 4 if i % 5 else 0], len(t or ""), "x", 1, 2, 3) for i, t in enumerate(texts)]
    return rows + [rows[10], (10, "other text of an id that is there", "en", "a", 0, "x", 1, 2, 3)]


@pytest.fixture(scope="module")
def rows():
    return made()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3, "doc_id")


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_empty_tables(spark, empty):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    results = [quality_rules.judge(empty), toxicity.judge(empty, none), compression_quality.judge(empty, none), language.judge(empty), substrings.judge(empty), packing.pack(empty), mixing.judge(empty), token_store.round_trip(empty), simhash.judge(empty), nearest.search(spark.createDataFrame([], "vec_id long, embedding array<float>"))]
    assert [r.count() for r in results] == [0] * len(results)
    assert quality_rules.keep_good(empty).columns == empty.columns == simhash.keep_first(empty).columns == substrings.clean(empty).columns == mixing.mixed(empty).columns


def measured(t):
    w, text = words(t), t or ""
    seen = {}
    for i in range(len(w) - 4):
        seen.setdefault(tuple(w[i : i + 5]), []).append(i)
    covered = {j for at in seen.values() if len(at) > 1 for i in at for j in range(i, i + 5)}
    lines = [x for x in text.split("\n") if words(x)]
    return len(w), sum(len(x.decode()) for x in w), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered)


def test_quality_measures(docs, rows):
    want = sorted((r[0], *(m := measured(r[1])), m[0] < 10 or 100 * m[4] > 20 * m[0]) for r in rows)
    got = sorted(tuple(r)[:7] for r in quality_rules.judge(docs).collect())
    assert got == want


def test_quality_hosts(spark):
    good, bad = " ".join(f"w{i}" for i in range(20)), "few"
    rows = [(i, good if host == "fine" or i % 10 == 0 else bad, host) for host in ("fine", "foul", None) for i in range(100)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = quality_rules.judge(df).groupBy("base_failed").agg(F.count_if("kept").alias("kept")).collect()
    assert {r.base_failed: r.kept for r in got} == {False: 100, True: 0}  # the good documents of bad hosts go too
    assert quality_rules.keep_good(df).count() == 100
    rates = {r.host: r.shrunk_rate for r in quality_rules.host_rates(quality_rules.measures(df, keep=[F.col("source")])).collect()}
    assert rates["fine"] > 0 and rates["foul"] < 0.9  # drawn towards the mean


def test_substrings(docs, rows, monkeypatch):
    own = {}
    for d, t, *_ in rows:
        w = words(t)
        for i in range(len(w) - 49):
            k = tuple(w[i : i + 50])
            own[k] = min(own.get(k, d), d)
    want = []
    for d, t, *_ in rows:
        w = words(t)
        gone = np.zeros(len(w), bool)
        for i in range(len(w) - 49):
            gone[i : i + 50] |= own[tuple(w[i : i + 50])] < d
        want.append((d, len(w), int(gone.sum()), hashlib.sha256(b" ".join(x for x, g in zip(w, gone, strict=True) if not g)).hexdigest()))
    assert sum(x[2] for x in want) > 500
    for crowd in (1000, 2):  # every shard as a crowd, too
        monkeypatch.setattr(substrings, "CROWD", crowd)
        assert sorted(tuple(r) for r in substrings.judge(docs).collect()) == sorted(want)
    assert set(substrings.clean(docs).columns) == set(docs.columns)


def test_automaton_knows_the_first_document():
    a = substrings.Automaton()
    a.add(list("abcbc"), 1)
    a.add(list("xbcbcd"), 2)
    assert a.match(list("zbcbcdbc"), 3) == [None, 1, 1, 2, None, None]


def fingerprint(t):
    w = (t or "").encode().lower().split()
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(b" ".join(w[i : i + 3]), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(docs, rows):
    ids, fps = [r[0] for r in rows], [fingerprint(r[1]) for r in rows]
    name = {i: i for i in ids}
    for _ in ids:
        for i, x in zip(ids, fps, strict=True):
            for j, y in zip(ids, fps, strict=True):
                if (x ^ y).bit_count() <= 3:
                    name[i] = name[j] = min(name[i], name[j])
    got = simhash.judge(docs).collect()
    assert sorted((r.doc_id, r.fingerprint) for r in got) == sorted((i, f"{x:016x}") for i, x in zip(ids, fps, strict=True))
    fp_name = {}
    for i, x in zip(ids, fps, strict=True):
        fp_name[x] = min(fp_name.get(x, i), name[i])
    assert all(r.component_id == fp_name[int(r.fingerprint, 16)] for r in got)
    group = list(range(len(fps)))
    for _ in ids:
        for i, x in enumerate(fps):
            for j, y in enumerate(fps):
                if (x ^ y).bit_count() <= 3:
                    group[i] = group[j] = min(group[i], group[j])
    least = {}
    for g, i in zip(group, ids, strict=True):
        least[g] = min(least.get(g, i), i)
    assert sorted(r.doc_id for r in simhash.keep_first(docs).select("doc_id").collect()) == sorted(least.values())


def test_simhash_keeps_texts_that_share_an_id_or_have_none(spark):
    a, b, c = ("alpha beta gamma delta", "one two three four five", "red green blue black white")
    rows = [(1, a, "x"), (1, b, "x"), (1, b, "x"), (None, c, "x"), (None, c, "x"), (2, a, "x"), (None, b, "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string, _first string").repartition(3)
    got = simhash.keep_first(df)
    assert got.columns == df.columns and sorted(got.collect(), key=str) == sorted([(1, a, "x"), (1, b, "x"), (None, c, "x")], key=str)
    told = simhash.judge(df.drop("_first").withColumn("_fp", F.lit(1))).collect()
    assert len(told) == 7
    assert {(r.doc_id, r.component_id) for r in told} == {(1, 1), (2, 1), (None, None), (None, 1)}


def test_simhash_crowded_keys(spark, monkeypatch):
    """Keys dealt by quarters lose no link."""
    rng = np.random.default_rng(2)
    base = int(rng.integers(1 << 62))
    fps = sorted({base ^ sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 5), replace=False)) for _ in range(300)})
    x = np.array(fps, np.uint64)
    df = spark.createDataFrame([(k, int(v)) for k, v in enumerate(x.view(np.int64))], "doc_id long, fp long")
    want = {r.doc_id: r.component_id for r in simhash.groups(df).collect()}
    monkeypatch.setattr(simhash, "CROWD", 8)
    assert {r.doc_id: r.component_id for r in simhash.groups(df).collect()} == want
    from dirloc.operators.components import least_label

    assert [want[k] for k in range(len(fps))] == least_label(len(x), *np.nonzero(np.bitwise_count(x[:, None] ^ x[None]) <= 3)).tolist()


def test_simhash_large_groups(spark, monkeypatch):
    """A bucket beyond its bound is split and loses no link; every pair within three bits shares a key."""
    monkeypatch.setattr(simhash, "BUCKET", 16)
    rng = np.random.default_rng(1)
    base = int(rng.integers(1 << 62))
    fps = sorted({base ^ sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 6), replace=False)) for _ in range(500)})
    at = np.arange(len(fps))
    x = np.array(fps, np.uint64)
    a, b = (np.concatenate(c) for c in zip(*simhash._forest(x, at, None), strict=True))
    from dirloc.operators.components import least_label

    i, j = np.nonzero(np.bitwise_count(x[:, None] ^ x[None]) <= 3)
    assert np.array_equal(least_label(len(x), a, b), least_label(len(x), i, j))
    df = spark.createDataFrame([(int(v), k) for k, v in enumerate(x.view(np.int64))], "fp long, vertex long")
    keys = {r.vertex: set(r.k) for r in df.select("vertex", simhash.keys(F.col("fp")).alias("k")).collect()}
    assert all(keys[p] & keys[q] for p, q in zip(i.tolist(), j.tolist(), strict=True))


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.path())


ODD = ["it's we'll I'VE ''s", "á é é. <|endoftext|>x", "ﬁ ² ½ a1b _x_ 日本語。 ΑΣ İ ẞ", "x\u0085y z !?%&*$#|", "\x00 a\x00b", "", "ü.!?"]


def test_token_ids_are_the_librarys(tokenizer, rows):
    enc = tokens.encoder(tokens.path())
    for t in ODD + [r[1] or "" for r in rows]:
        assert np.frombuffer(enc.ids(t.encode()), enc.kind).tolist() == tokenizer.encode(t, add_special_tokens=False).ids


def test_token_ids_of_a_batch(tokenizer, rows):
    texts = [*ODD, None, *[r[1] for r in rows]]
    enc = tokens.Encoder(tokens.path())
    for _ in range(2):
        got = enc.each(pa.array(texts), 1)
        assert [x.tolist() for x in got] == [[*tokenizer.encode(t or "", add_special_tokens=False).ids, 1] for t in texts]


def test_words_that_come_again_stay_known(tokenizer, monkeypatch):
    """New words, however many, do not push out those that come again, and no more than the bounds are kept."""
    monkeypatch.setattr(tokens, "CACHE", 50)
    enc, asked = tokens.Encoder(tokens.path()), []
    learn = enc._learn
    monkeypatch.setattr(enc, "_learn", lambda new: asked.extend(new) or learn(new))
    letters = "abcdefghij"
    for k in range(30):
        text = "again Again, again. " + " ".join(f"new{letters[k // 10]}{letters[k % 10]}{letters[i // 10]}{letters[i % 10]}" for i in range(40))
        assert enc.each(pa.array([text]), 1)[0].tolist() == [*tokenizer.encode(text, add_special_tokens=False).ids, 1]
        assert len(enc.known) <= 50 and len(enc.fresh) <= 100
    assert asked.count("again") == 1 and len(asked) < 30 * 40 + 10


def encoded(tokenizer, t, end):
    return np.array(tokenizer.encode(t or "", add_special_tokens=False).ids + [end], "<u4")


def test_token_store_round_trip(spark, docs, rows, tokenizer):
    want = sorted((r[0], len(x := encoded(tokenizer, r[1], 2)), zlib.crc32(x.tobytes())) for r in rows)
    got = sorted(token_store.round_trip(docs).collect(), key=lambda r: r.start)
    assert sorted((r.doc_id, r.n_tokens, r.ids_crc32) for r in got) == want
    assert [r.doc_id for r in got] == sorted(r[0] for r in rows)
    assert [r.start for r in got] == np.cumsum([0] + [r.n_tokens for r in got[:-1]]).tolist()


def test_token_store_shares_chunks_and_finds_damage(spark, docs, tmp_path):
    path = f"file://{tmp_path}/store"
    token_store.write(docs, path)
    root = token_store.verify(spark, path)
    chunks = spark.read.parquet(f"{path}/chunks")
    used = spark.read.parquet(f"{path}/recipes").select(F.explode("digests")).count()
    assert chunks.count() == chunks.select("digest").distinct().count() < used and len(root) == 64
    bad = chunks.withColumn("data", F.lit(token_store.zstandard.compress(b"\1\0"))).collect()
    spark.createDataFrame(bad, chunks.schema).write.mode("overwrite").parquet(f"{path}/chunks")
    with pytest.raises(Exception, match="missing or damaged"):
        token_store.read(spark, path).collect()


def test_chunks_move_with_their_words():
    rng = np.random.default_rng(0)
    ids = rng.integers(0, 40000, 20000).astype(np.uint16)
    pieces = lambda x: {x[a:b].tobytes() for a, b in zip([0, *token_store.cuts(x)], token_store.cuts(x), strict=False)}
    a, b = pieces(ids), pieces(np.concatenate([ids[:7], ids]))
    assert len(a & b) > 0.6 * len(a)
    assert max(map(len, a)) <= 2 * token_store.MOST


def test_packing(docs, rows, tokenizer):
    got = packing.pack(docs, with_ids=True).collect()
    want = sorted(encoded(tokenizer, r[1], 1).tobytes() for r in rows)
    whole, sequences = {}, {}
    for r in got:
        assert zlib.crc32(np.array(r.ids, "<u4").tobytes()) == r.ids_crc32 and len(r.ids) == r.length > 0
        sequences.setdefault(r.sequence_id, []).append((r.offset, r.length))
        whole.setdefault((r.doc_id, r.doc_tokens), []).append((r.start, r.ids))
    for s in sequences.values():
        assert [o for o, _ in sorted(s)] == np.cumsum([0] + [n for _, n in sorted(s)[:-1]]).tolist() and sum(n for _, n in s) <= 2048
    assert sum(r.length for r in got) == sum(len(x) // 4 for x in want)
    joined = [np.array([i for _, ids in sorted(p) for i in ids], "<u4").tobytes() for (d, n), p in whole.items() if sum(len(i) for _, i in p) == n]
    assert set(joined) <= set(want) and len(joined) >= len(whole) - 2  # rows that share an id and a length are one entry


def test_packing_plan_is_the_best():
    rng = np.random.default_rng(2)
    for _ in range(20):
        places = [0, *np.cumsum(rng.integers(1, 30, 25)).tolist()]
        prices = [0.0, *rng.choice([0.0, 1.0, 16.0], 25).tolist()]
        cost, _ = packing.plan(places, prices, 64)
        best = [0.0] + [np.inf] * 25
        for j in range(1, 26):
            for i in range(j):
                n = places[j] - places[i]
                if n <= 64:
                    best[j] = min(best[j], best[i] + (0 if n & (n - 1) == 0 else 64 - n) + prices[j] + packing.SEQUENCE)
        assert cost == pytest.approx(best)


def test_mixing(docs, rows):
    size, sizes = {}, [(r[3], len(words(r[1]))) for r in rows]
    for s, n in sizes:
        size[s] = size.get(s, 0) + n
    order = sorted((s for s in size if s is not None)) + [None]
    weight = {s: 1 + i % 3 for i, s in enumerate(order)}
    target, free, left = {}, list(order), float(sum(size.values()))
    while True:
        w = sum(weight[s] for s in free)
        over = [s for s in free if left * weight[s] / w > 3 * size[s]]
        if not over:
            break
        for s in over:
            target[s] = 3.0 * size[s]
            free.remove(s)
        left = sum(size.values()) - sum(target.values())
    target |= {s: left * weight[s] / w for s in free}
    got = mixing.judge(docs).collect()
    assert len(got) == len(rows) and all(0 <= r.taken <= 3 * r.size for r in got)
    by = {}
    for r in got:
        by.setdefault((r.source_size, round(r.target, 6)), []).append(r.taken)
    assert set(by) == {(size[s], round(target[s], 6)) for s in order}
    for (_, t), taken in by.items():
        assert abs(sum(taken) - t) <= 5 * mixing.LEAST_SLOT
    assert sorted(map(tuple, got)) == sorted(map(tuple, mixing.judge(docs.repartition(5)).collect()))


def test_mixing_slots_are_what_is_taken(docs):
    slots = mixing.assemble(docs).groupBy("doc_id").agg(F.sum(F.col("end") - F.col("first")).alias("n")).collect()
    taken = mixing.judge(docs).groupBy("doc_id").agg(F.sum("taken").alias("n")).where("n > 0").collect()
    assert {r.doc_id: r.n for r in slots} == {r.doc_id: r.n for r in taken}


def test_nearest(spark):
    rng = np.random.default_rng(4)
    rows = [(i, rng.normal(0, 0.1, 8).tolist()) for i in range(400)] + [(50, [0.0] * 8), (900, None), (901, [None] * 8), (902, [float("nan")] * 8), (903, [float("inf")] * 8)]
    rows += [(1000 + i, rows[3][1]) for i in range(40)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    ok = [(i, np.floor(256 * np.array(v, np.float32).astype(float))) for i, v in rows if v and None not in v and np.isfinite(v).all()]
    want = []
    for i, q in ok:
        if i % 50 == 0:
            best = sorted((-int(q @ x), j) for j, x in ok if j != i)[:5]
            want += [(i, k + 1, j, -s) for k, (s, j) in enumerate(best)]
    assert sorted(map(tuple, nearest.search(df).collect())) == sorted(want)  # ties to the smaller id, each row of id 50 by itself
    assert sorted(map(tuple, nearest.search(df.withColumn("cell", F.lit(1)), pivots=40).collect())) == sorted(want)
    few = nearest.search(df.where("vec_id < 3")).collect()
    assert {(r.query_id, r.rank) for r in few} == {(0, 1), (0, 2)}


def test_nearest_bounds_rule_out_far_cells():
    p = np.array([[100.0, 0.0], [-100.0, 0.0]])
    assert nearest.needed({0: (5.0, 105.0)}, {0: (50, 5.0, 105.0), 1: (50, 5.0, 105.0)}, p, 5) == [(0, 0)]
    # where a query's id has many rows of its own, its cell does not promise enough
    assert nearest.needed({0: (5.0, 105.0)}, {0: (8, 5.0, 105.0), 1: (50, 5.0, 105.0)}, p, 5, 6) == [(0, 0), (0, 1)]


def test_nearest_finds_neighbours_beside_copies_of_the_query(spark):
    rows = [(50, [0.9, 0.0])] * 8 + [(i, [-0.9 + i / 1000, 0.01]) for i in range(1, 40)]
    got = nearest.search(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), pivots=8).collect()
    q, *_ = whole = [np.floor(256 * np.array(v, np.float32).astype(float)) for _, v in rows]
    best = sorted((-int(q @ x), i) for (i, _), x in zip(rows, whole, strict=True) if i != 50)[:5]
    assert sorted(map(tuple, got)) == sorted((50, k + 1, i, -s) for k, (s, i) in enumerate(best) for _ in range(8))


def labelled(spark, n=600):
    rng = np.random.default_rng(5)
    plain = [f"word{i}" for i in range(300)]
    bad = ["nastyone", "nastytwo", "nastythree"]
    docs, labels = [], []
    for i in range(n):
        w = rng.choice(plain, rng.integers(30, 80)).tolist()
        toxic, quality = int(i % 5 == 0), int(i % 4 != 0)
        if toxic:
            for k in range(4):
                w.insert(int(rng.integers(len(w))), bad[int(rng.integers(3))].upper() + "!" * (k % 2))
        if not quality:
            w = [x + "$%&" for x in w]
        docs.append((i, " ".join(w), ["en", "de"][i % 2], "s", 0))
        labels.append((i, quality, toxic))
    docs += [(n, None, None, None, 0), (n + 1, "", None, None, 0)]
    return spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long"), spark.createDataFrame(labels + [(n, 1, None)], "doc_id long, quality int, toxic int")


def test_toxicity_learns_spans(spark):
    docs, labels = labelled(spark)
    got = toxicity.judge(docs, labels).join(labels, "doc_id").where("toxic is not null").collect()
    held = [r for r in got if r.held_out]
    assert held and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert all(r.predicted == r.toxic for r in held)
    assert all(bool(r.spans) == bool(r.toxic) for r in held)
    assert toxicity.judge(docs, labels).where("score is null or score < 0 or score > 1").count() == 0


def test_toxicity_scores_by_hand(spark):
    """Scores and spans of whole texts from the fitted weights, word by word, in plain Python."""
    docs, labels = labelled(spark, 200)
    long = " ".join(["word1 word2\u0085x"] * 3000 + ["NASTYONE!"] + ["word3\u00a0word4"] * 500)
    docs = docs.unionByName(spark.createDataFrame([(900, long, None, None, 0), (900, long, None, None, 0)], docs.schema)).withColumn("spans", F.lit(1)).withColumn("score", F.lit("x"))
    m = toxicity.fit(common.labelled_sample(docs, labels, "toxic", 4, 2, toxicity.SAMPLE_ROWS))
    got = toxicity.judge(docs, labels).collect()
    assert sum(r.doc_id == 900 for r in got) == 2
    text = {r.doc_id: r.text or "" for r in docs.collect()}
    change = np.exp(m.change)
    for r in got:
        ws = text[r.doc_id].encode().split()
        e = [float(sum(m.weights[f] for f in m.features(w.decode()))) for w in ws]
        f = np.zeros((len(ws), 2))
        b = np.ones((len(ws), 2))
        for i, x in enumerate(e):
            f[i] = (np.ones(2) if not i else f[i - 1] @ change) * [1, np.exp(x)]
            f[i] /= f[i].sum()
        for i in range(len(ws) - 2, -1, -1):
            b[i] = change @ (b[i + 1] * [1, np.exp(e[i + 1])])
            b[i] /= b[i].sum()
        p = (f * b)[:, 1] / (f * b).sum(1) if ws else np.zeros(0)
        top = float(np.clip(np.log(p.max() / (1 - p.max())), -10, 10)) if ws else -10.0
        s = 1 / (1 + np.exp(-(np.array([top, np.log1p(p.sum()), 1]) @ m.curve)))
        assert r.score == pytest.approx(s, abs=1e-6) and r.predicted == (r.score >= 0.3)
        marked = [i for x in r.spans for i in range(x["first"], x["end"])]
        assert marked == np.flatnonzero(p > 0.5).tolist()
        for x in r.spans:
            assert text[r.doc_id][x["begin"] : x["stop"]].encode().split() == ws[x["first"] : x["end"]]


def test_messages_are_the_exact_marginals():
    rng = np.random.default_rng(6)
    lengths = np.array([3, 0, 5, 1])
    e, change = rng.normal(size=9), rng.normal(size=(2, 2))
    got, at = toxicity.messages(e, lengths, change), 0
    for n in lengths:
        odds = np.zeros((n, 2))
        for tags in np.ndindex(*(2,) * n):
            s = np.exp(sum(e[at + i] * t for i, t in enumerate(tags)) + sum(change[a, b] for a, b in zip(tags, tags[1:], strict=False)))
            for i, t in enumerate(tags):
                odds[i, t] += s
        if n:
            assert np.allclose(got[at : at + n], np.log(odds[:, 1] / odds[:, 0]))
        at += n


def test_compression_quality(spark):
    docs, labels = labelled(spark)
    got = compression_quality.judge(docs, labels).join(labels, "doc_id").collect()
    held = [r for r in got if r.held_out and r.doc_id < 600]
    assert np.mean([r.predicted == r.quality for r in held]) > 0.95
    assert len(got) == 601 and all(0 <= r.score <= 1 for r in got)


def test_compression_by_hand(spark):
    """Scores of whole texts by direct calls of the compressor; whole texts are learned from."""
    import zstandard

    docs, labels = labelled(spark, 300)
    docs = docs.unionByName(spark.createDataFrame([(900, "word1 " * 20_000, None, None, 0), (900, "word1 " * 20_000, None, None, 0)], docs.schema)).withColumn("score", F.lit("x"))
    rows = common.labelled_sample(docs, labels, "quality", 5, 0, 8000)
    text = {r.doc_id: (r.text or "").encode() for r in docs.collect()}
    assert sorted(t.encode() for t, _ in rows) == sorted(t for i, t in text.items() if i < 300 and zlib.crc32(str(i).encode()) % 5)
    m = compression_quality.fit(rows)
    size = lambda t, d: len(zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False).compress(t))
    for r in compression_quality.judge(docs, labels).collect():
        t = text[r.doc_id]
        good, bad = size(t, m.good), size(t, m.bad)
        x = 10 * np.array([(bad - good) / (len(t) + 1), (bad - good) / max(good, bad)])
        assert r.score == pytest.approx(1 / (1 + np.exp(-(x @ m.weights[:2] + m.weights[2]))))


def test_language_by_hand(spark):
    """The weights by a dense run of the same learner, the predictions without kept sums."""
    rows = [("the and of that this these", "en"), ("der und die ist das über", "de"), ("le la et les des été", "fr"), ("THE thing that was", "en"), ("nicht ein Haus", "de")] * 6
    m = language.fit(rows)
    langs, n = ["de", "en", "fr"], 4 * len(rows) // 5
    share = lambda t: np.bincount([g for w in language._LETTERS.findall(t.lower()) for g in language.grams(w)], minlength=language.BUCKETS) / max(1, sum(len(language.grams(w)) for w in language._LETTERS.findall(t.lower())))
    x = np.array([share(t) for t, _ in rows])
    idf = np.log((1 + n) / (1 + (x[:n] > 0).sum(0))) + 1
    x = np.column_stack([x * idf * language.SCALE, np.ones(len(x))])
    z, q = np.zeros((x.shape[1], 3)), np.zeros((x.shape[1], 3))
    weights = lambda: np.where(np.abs(z) <= language.L1, 0, -(z - np.sign(z) * language.L1) / ((language.BETA + np.sqrt(q)) / language.ALPHA + language.L2))
    for _ in range(language.EPOCHS):
        for v, (_, lang) in zip(x[:n], rows, strict=False):
            w = weights()
            p = np.exp(v @ w - (v @ w).max())
            p /= p.sum()
            p[langs.index(lang)] -= 1
            g = v[:, None] * p
            z += g - (np.sqrt(q + g * g) - np.sqrt(q)) / language.ALPHA * w
            q += g * g
    w = weights()
    assert m.languages == langs and np.allclose(m.weights, w[:-1] * idf[:, None] * language.SCALE) and np.allclose(m.bias, w[-1])
    texts = ["that house", "Das Über-Haus 12!", "l'été des", None, "12 #!", "² ½ ①", "\u3007\u2160", "the " * 30_000]
    df = spark.createDataFrame([(i, t, "x", "x") for i, t in enumerate(texts)] + [(0, texts[0], "x", "x")], "doc_id long, text string, lang_pred string, score string")
    got = language.predict(df, m).collect()
    assert len(got) == len(texts) + 1
    for r in got:
        t = texts[r.doc_id]
        if t is None or not any(c.isalpha() for c in t):
            assert (r.lang_pred, r.score) == ("und", 0.0)
            continue
        s = (share(t) @ m.weights + m.bias) / m.temperature
        p = np.exp(s - s.max()) / np.exp(s - s.max()).sum()
        assert r.lang_pred == langs[int(p.argmax())] and r.score == pytest.approx(p.max())


def test_language(spark, sf):
    docs = common.documents(spark, sf)
    got = language.judge(docs).join(docs.select("doc_id", "lang"), "doc_id").where("lang is not null and lang_pred != 'und'").collect()
    assert np.mean([r.lang == r.lang_pred for r in got if r.held_out]) > 0.95


def test_every_language_is_learned(spark):
    rows = [(i, f"text{i % 400} of its own", f"l{i % 400}") for i in range(1200)] + [(5, "rare tongue", "zz")]
    got = language.sample(spark.createDataFrame(rows, "doc_id long, text string, lang string"), modulus=3, held=1, most=800)
    usable = {r[2] for r in rows if zlib.crc32(str(r[0]).encode()) % 3 != 1}
    assert {lang for _, lang in got} == usable and len(got) <= 2 * 2 * len(usable)


def test_samples_are_bounded_rows(spark):
    docs = spark.createDataFrame([(i % 3, f"text {i}") for i in range(90)], "doc_id long, text string")
    labels = spark.createDataFrame([(0, 1), (1, 0), (2, 1)], "doc_id long, quality int")
    assert len(common.labelled_sample(docs, labels, "quality", 5, 0, 10)) <= 10


def test_equal_rows_lose_equal_words(spark):
    """Many equal rows of one id: lists do not grow with their number."""
    words_ = " ".join(f"v{i}" for i in range(120))
    rows = [(1, words_)] + [(2, "head " + words_)] * 40 + [(None, words_)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert {(r.doc_id, r.n_words, r.n_removed) for r in substrings.judge(df).collect()} == {(1, 120, 0), (2, 121, 120), (None, 120, 0)}
    keyed = df.select("doc_id", F.xxhash64("doc_id", "text").alias("row"), "text")
    assert [len(r.at) for r in substrings.removals(keyed).collect()] == [71]


def test_stages_leave_clashing_columns_alone(spark):
    text = " ".join(f"u{i}" for i in range(60))
    names = ["_copies", "_id", "_first", "_row", "row", "at", "slot", "_d", "_m", "_t", "_host", "base_failed", "number"]
    df = spark.createDataFrame([(i, text + f" {i} {i + 1} {i * 7}", "en", "s", len(text), *["x"] * len(names)) for i in range(5)], "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{n} string" for n in names))
    for stage in (quality_rules.keep_good, simhash.keep_first, substrings.clean, mixing.mixed):
        got = stage(df)
        assert got.columns == df.columns and got.count() >= 1 and all(r[n] == "x" for r in got.collect() for n in names), stage
    assert packing.pack(df).agg(F.countDistinct("doc_id")).first()[0] == 5


def test_mix_ends_inside_a_document(spark):
    """A source that is one long document gets its target to the word."""
    big, small = "  " + " ".join(f"w{i}" for i in range(3000)) + "\n", "a b\tc"
    df = spark.createDataFrame([(1, big, "en", "a", len(big))] + [(i, small, "en", "b", 5) for i in range(2, 400)], "doc_id long, text string, lang string, source string, n_chars long")
    want = {r.source: r.n for r in mixing.judge(df).join(df.select("doc_id", "source"), "doc_id").groupBy("source").agg(F.sum("taken").alias("n")).collect()}
    got = mixing.mixed(df).collect()
    mine = {s: sum(len(words(r.text)) for r in got if r.source == s) for s in want}
    assert mine == want and want["a"] < 3000
    assert all(big.startswith(r.text) and r.n_chars == len(r.text) for r in got if r.source == "a")


def test_pipeline_against_brute_force(spark, sf):
    """Up to the mix, row by row; then the mix and the pieces by what they must add up to."""
    import corpus_pipeline as p

    docs = common.documents(spark, sf)
    step = dict(p.STAGES)
    rows = {r.doc_id: r for r in docs.collect()}
    good = {i for i, r in rows.items() if (m := measured(r.text))[0] >= 10 and 100 * m[4] <= 20 * m[0]}
    kept = step["quality_rules"](spark, docs, sf)
    assert {r.doc_id for r in kept.collect()} == good
    fps = {i: fingerprint(rows[i].text) for i in good}
    name = {i: i for i in good}
    for _ in range(8):
        for i in good:
            for j in good:
                if (fps[i] ^ fps[j]).bit_count() <= 3:
                    name[i] = name[j] = min(name[i], name[j])
    one = step["simhash"](spark, kept, sf)
    assert {r.doc_id for r in one.collect()} == set(name.values())
    clean = step["substrings"](spark, one, sf)
    own = {}
    for i in sorted(set(name.values())):
        w = words(rows[i].text)
        for k in range(len(w) - 49):
            own.setdefault(tuple(w[k : k + 50]), i)
    left = {}
    for i in set(name.values()):
        w = words(rows[i].text)
        gone = np.zeros(len(w), bool)
        for k in range(len(w) - 49):
            gone[k : k + 50] |= own[tuple(w[k : k + 50])] < i
        if not gone.all():
            left[i] = [x for x, g in zip(w, gone, strict=True) if not g]
    cleaned = clean.collect()
    assert {r.doc_id: words(r.text) for r in cleaned} == left and all(r.n_chars == len(r.text) for r in cleaned if len(words(r.text)) < len(words(rows[r.doc_id].text)))
    mixed = step["mixing"](spark, clean, sf)
    taken = {r.doc_id: r for r in mixing.judge(clean).collect()}
    copies = {r.doc_id: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    assert copies == {i: n for i, r in taken.items() if (n := -(-r.taken // r.size))}
    words_of = {}
    for r in mixed.collect():
        words_of[r.doc_id] = words_of.get(r.doc_id, 0) + len(words(r.text))
        assert left[r.doc_id][: len(words(r.text))] == words(r.text)
    assert words_of == {i: r.taken for i, r in taken.items() if r.taken}
    assert mixed.columns == docs.columns
    pieces = step["packing"](spark, mixed, sf).collect()
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokens.path())
    whole = {}
    for r in sorted(pieces, key=lambda r: r.start):
        whole.setdefault((r.doc_id, r.row), []).extend(r.ids)
    got = sorted((d, tuple(ids)) for (d, _), ids in whole.items())
    assert got == sorted((r.doc_id, tuple(encoded(tok, r.text, 1).tolist())) for r in mixed.collect())
