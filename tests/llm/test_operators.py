"""Each llm operator against brute force, and on nulls, empties, ties, repeats and extra columns."""

import hashlib
import zlib
from collections import Counter

import numpy as np
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from blockloom.llm import encode, exact_dedup, line_dedup, neighbours, ngram_join, packing, ppm, quality, queries, repeat_cut, source_mix

SCHEMA = "doc_id long, text string, source string, digest string, id long"
LINE = "this line is long enough to be counted as a repeated one"
ROWS = [
    (1, None, "a", "x", 0), (2, "", "a", "x", 0), (3, "Hello World one two three four five", None, "x", 0), (4, "hello world one two three four five", "b", "x", 0),
    (5, f"first\n{LINE}\nlast", "b", "x", 0), *[(i, f"  {LINE.upper()}\t\nbody {i}", "c", "x", 0) for i in range(6, 11)],
    (11, "word " * 3000, "a", "x", 0), (12, " \n\t ", "a", "x", 0), (13, "é" * 900, "c", "x", 0), (13, "é" * 900, "c", "x", 0), (None, "no id at all", None, "x", 0),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def texts(spark):
    return {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}


def test_every_operator_on_odd_and_empty_tables(spark, odd, none):
    model = quality.fit([])
    for docs, n in ((odd, len(ROWS)), (none, 0)):
        assert exact_dedup.exact_groups(docs).count() == n
        assert line_dedup.drop_lines(docs).count() == n
        assert line_dedup.drop_lines(docs, broadcast_bytes=-1).count() == n
        assert ngram_join.near_groups(docs).count() == n
        assert repeat_cut.cut_repeats(docs).count() == n
        assert source_mix.mix(docs).count() == n
        assert quality.score(docs, model, ["doc_id"]).where("score = 0.5").count() == n
        assert ppm.score_corpus(docs, F.col("doc_id") % 2 == 1).count() == n
        packed = packing.pack_sequences(docs).toPandas()
        assert packed["copy"].nunique() == n
        assert packing.packed_rows(docs).count() >= (n > 0)


def test_exact_dedup_and_index(spark, odd):
    got = {(r["doc_id"], r["kept"]) for r in exact_dedup.exact_groups(odd).collect()}
    assert {(1, False), (2, True), (3, False), (4, True), (13, True), (13, False), (None, True)} <= got
    kept = exact_dedup.drop_exact_copies(odd)
    assert sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 2, 4, 5, 6, 7, 8, 9, 10, 11, 12, 13] and kept.columns == odd.columns
    index = exact_dedup.DigestIndex(spark)
    index.append(odd.where("doc_id < 5"))
    before = index.read().count()
    index.append(odd, batch=1)
    assert index.read().groupBy("digest").count().where("count > 1").count() == 0 and before == 2
    assert index.read().where("batch = 1").count() == index.read().count() - before


def test_lines_both_ways(odd):
    for size in (1 << 20, -1):
        got = {r["doc_id"]: r for r in line_dedup.drop_lines(odd, broadcast_bytes=size).where("doc_id is not null").collect()}
        assert got[10]["n_dropped"] == 0 and got[9]["n_dropped"] == 1 and got[9]["kept_text"] == "body 9" and got[5]["kept_text"] == "first\nlast"


def test_perfect_hash_is_minimal():
    keys = np.unique(np.random.default_rng(1).integers(0, 2**63, 20_000, dtype=np.uint64))
    at = line_dedup.PerfectHash.build(keys).slots(keys)
    assert sorted(at) == list(range(len(keys)))


def test_near_groups_by_brute_force(spark):
    rows, rng = [], np.random.default_rng(3)
    base = [f"w{i}" for i in range(60)]
    for i in range(60):  # a chain of copies of which only neighbours link
        words = list(base)
        words[:i] = [f"x{i}_{j}" if j == i - 1 else f"y{j}" for j in range(i)]
        rows.append((i, " ".join(words)))
    rows += [(100 + i, " ".join(rng.choice(base, 30))) for i in range(20)] + [(200, None), (201, "One two"), (202, "one  TWO"), (203, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for tile in (ngram_join.TILE, 4):
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.near_groups(docs, tile=tile).collect()}
        sets = {}
        for i, t in rows:
            w = (t or "").lower().split()
            sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or ({tuple(w)} if w else set())
        comp = {i: i for i in sets}
        for _ in range(70):
            for a in sets:
                for b in sets:
                    if sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                        comp[a] = comp[b] = min(comp[a], comp[b])
        assert got == {i: (len(s), comp[i]) for i, s in sets.items()}


def test_repeats_by_brute_force(spark):
    t = {k: v.encode() for k, v in list(texts(spark).items())[:60]}
    t |= {1000: b"a" * 1500, 1001: b"xy" * 300, 1002: b"q" + t[0][:500]}
    docs = spark.createDataFrame([(k, v.decode(errors="ignore")) for k, v in t.items()], "doc_id long, text string")
    raw = {r["doc_id"]: r["text"].encode() for r in docs.collect()}
    seen = Counter(b[i : i + 400] for b in raw.values() for i in range(len(b) - 399))
    for r in repeat_cut.cut_repeats(docs).collect():
        b = raw[r["doc_id"]]
        cover = np.zeros(len(b) + 1, int)
        for i in range(len(b) - 399):
            if seen[b[i : i + 400]] > 1:
                cover[i] += 1
                cover[i + 400] -= 1
        gone = np.cumsum(cover)[:-1] > 0
        kept = np.frombuffer(b, np.uint8)[~gone].tobytes()
        assert (r["n_bytes"], r["n_removed"], r["kept_sha256"]) == (len(b), gone.sum(), hashlib.sha256(kept).hexdigest())
        assert r["n_spans"] == (np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum()


def test_packing_is_lossless_and_bounded(spark, odd):
    lib = encode.encoder(encode.vocabulary())
    docs = odd.where("doc_id is not null").dropDuplicates(["doc_id"])
    got = packing.pack_sequences(docs, capacity=64).toPandas()
    for r in docs.collect():
        ids = np.frombuffer(lib._slow(r["text"] or "") + b"\0\0\0\0", "<u4")
        mine = got[got.doc_id == r["doc_id"]].sort_values("piece")
        assert mine["length"].sum() == len(ids)
        for p in mine.itertuples():
            assert zlib.crc32(ids[p.start : p.start + p.length].tobytes()) == p.ids_crc32
    for _, seq in got.groupby("sequence_id"):
        seq = seq.sort_values("offset")
        assert seq["length"].sum() <= 64 and (seq["offset"] == seq["length"].cumsum() - seq["length"]).all()
    assert got["sequence_id"].nunique() <= packing.lower_bound(got["length"].to_numpy(), 64) + 1
    rows = packing.packed_rows(docs, capacity=64, window_tokens=500).collect()
    back = {}
    for r in rows:
        ids, pos = np.frombuffer(r["ids"], "<u2"), np.frombuffer(r["positions"], "<u2")
        for d, k, a, b in zip(r["doc_ids"], r["pieces"], r["cu_seqlens"], r["cu_seqlens"][1:], strict=False):
            back[d, k] = ids[a:b]
            assert (pos[a:b] == np.arange(b - a)).all()
    whole = {d: np.concatenate([back[x] for x in sorted(back) if x[0] == d]) for d, _ in back}
    assert all((whole[r["doc_id"]] == np.frombuffer(lib._slow(r["text"] or "") + b"\0\0\0\0", "<u4")).all() for r in docs.collect())


def test_bound_never_above_best_fit():
    rng = np.random.default_rng(0)
    for _ in range(50):
        x = rng.integers(1, 101, rng.integers(1, 60))
        bins, _ = packing.best_fit_decreasing(x, 100)
        assert packing.lower_bound(x, 100) <= bins.max() + 1
    assert packing.lower_bound(np.array([51, 51, 51]), 100) == 3


def test_model_is_a_distribution_and_adaptive_agrees_in_kind():
    stream = np.frombuffer(b"\n\n\n\n\nabracadabra abracadabra \n", np.uint8)
    live = np.ones(len(stream), bool)
    live[:5] = False
    code, count = np.unique(ppm.codes(stream, 5)[live], return_counts=True)
    model = ppm.Model(code, count, 5)
    for context in (b"\n\n\n\n\n", b"zzzzz", b"abrac", b"acada", b"ra ab"):
        total = 0.0
        for s in range(256):
            x = np.frombuffer(context + bytes([s]), np.uint8)
            total += 10 ** model.cost(x, np.arange(6) == 5)[5]
        assert abs(total - 1) < 1e-9
    fresh = ppm.AdaptiveModel(3)
    first = fresh.score(b"abracadabra")
    assert fresh.score(b"abracadabra") > first


def test_quality_held_out(spark):
    folder = SMALL.replace("0.001", "0.01")
    got = queries.op6_quality(spark, folder).join(spark.read.parquet(f"{folder}/labels.parquet"), "doc_id").where("held_out").toPandas()
    good, bad = got[got.quality == 1], got[got.quality == 0]
    assert len(good) and len(bad)
    assert (good.predicted == 1).mean() >= 0.95 and (bad.predicted == 0).mean() >= 0.5  # no constant does both
    above = (good.score.to_numpy()[:, None] > bad.score.to_numpy()[None, :]).mean()
    assert above >= 0.95


def test_quality_trains_within_its_byte_budget(spark, odd):
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 13)], "doc_id long, quality int")
    assert quality.train(odd, labels).table.any()
    assert not quality.train(odd, labels, max_bytes=0).table.any() and not quality.train(odd, labels.limit(0)).table.any()


def test_mix_meets_targets(spark):
    got = queries.op9_source_mix(spark, SMALL).join(spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "source"), "doc_id").toPandas()
    assert (got.taken <= 2 * got["size"]).all()
    by = got.groupby("source", dropna=False).agg(target=("target", "first"), taken=("taken", "sum"), most=("size", "max"), size=("source_size", "first"))
    assert (abs(by.target - by.taken) <= by.most).all() and (by.target <= 2 * by["size"] + 1e-6).all()
    assert abs(by.target.sum() - 1.5 * by["size"].sum()) < 1e-3


def test_neighbours_recall(spark):
    rng = np.random.default_rng(2)
    x = rng.standard_normal((1500, 32))
    rows = [(i, [float(c) for c in v]) for i, v in enumerate(x)] + [(5000, None), (5001, [0.0] * 32), (5002, [float("nan")] * 32), (5003, [1.0]), (5004, [float(c) for c in x[0]])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = neighbours.search(df, F.col("vec_id") % 20 == 0, shard_rows=400).toPandas()
    assert not set(got.vec_id) & {5000, 5001, 5002, 5003}
    x, ids = np.vstack([x, x[:1]]), np.array([*range(1500), 5004])
    hits = 0
    for q, part in got.groupby("query_id"):
        assert list(part.sort_values("rank")["rank"]) == list(range(1, 21)) and q not in set(part.vec_id)
        s = x @ x[np.flatnonzero(ids == q)[0]]
        s[ids == q] = -np.inf
        hits += len(set(ids[np.lexsort((ids, -s))[:20]]) & set(part.vec_id))
    assert hits >= 0.9 * len(got)


def test_neighbours_recall_on_the_given_vectors(spark):
    for folder in (SMALL, SMALL.replace("0.001", "0.1")):
        rows = [(r[0], r[1]) for r in spark.read.parquet(f"{folder}/embeddings.parquet").select("vec_id", "embedding").collect()]
        ids = np.array([i for i, v in rows if v is not None])
        x = np.array([v for _, v in rows if v is not None], float)
        got = queries.op1_nearest_vectors(spark, folder).toPandas()
        hits = 0
        for q, part in got.groupby("query_id"):
            s = (x * x[np.flatnonzero(ids == q)[0]]).sum(1)
            s[ids == q] = -np.inf
            best = np.lexsort((ids, -s))[:20]
            hits += len(set(ids[best]) & set(part.vec_id))
            assert np.allclose(sorted(part.score), sorted(s[np.isin(ids, part.vec_id)]))
        assert len(got) == 20 * (ids % 20 == 0).sum() and hits >= 0.93 * len(got)


@pytest.mark.parametrize("n", [0, 1, 2, 5, 21, 60])
def test_neighbours_of_few_vectors_are_all(spark, n):
    x = np.random.default_rng(n).standard_normal((n, 16))
    df = spark.createDataFrame([(i, [float(c) for c in v]) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = neighbours.search(df, F.col("vec_id") % 20 == 0).toPandas()
    assert len(got) == len(range(0, n, 20)) * min(20, max(0, n - 1))
    for q, part in got.groupby("query_id"):
        assert sorted(part["rank"]) == list(range(1, len(part) + 1)) and q not in set(part.vec_id)


def unlike_pair():
    """Two words of 1,024 bytes whose polynomial fingerprints modulo 2^64 are equal for every odd base."""
    word = "a"
    while len(word) < 1024:
        word += word.translate(str.maketrans("ab", "ba"))
    return word, word.translate(str.maketrans("ab", "ba"))


def test_words_that_collide_in_polynomial_hashes_stay_apart(spark):
    a, b = unlike_pair()
    docs = spark.createDataFrame([(0, a), (1, b), (2, f"{a} x"), (3, f"{b} x")], "doc_id long, text string").coalesce(1)
    near = {r["doc_id"]: r["component_id"] for r in ngram_join.near_groups(docs).collect()}
    assert near == {i: i for i in range(4)}
    lib = encode.encoder(encode.vocabulary())
    crc = {r["doc_id"]: r["ids_crc32"] for r in packing.pack_sequences(docs).collect()}
    ids = {i: lib._slow(t) + b"\0\0\0\0" for i, t in ((0, a), (1, b), (2, f"{a} x"), (3, f"{b} x"))}
    assert crc == {i: zlib.crc32(x) for i, x in ids.items()}
    packed = packing.packed_rows(docs).collect()
    assert sum(r["n_tokens"] for r in packed) == sum(len(x) // 4 for x in ids.values())
    known = {r["doc_id"]: r["n_known"] for r in ppm.score_corpus(docs, F.col("doc_id") % 2 == 1).collect()}
    assert known == {0: 2, 1: 1, 2: 3, 3: 2}
    cut = {r["doc_id"]: r["n_removed"] for r in repeat_cut.cut_repeats(docs).collect()}
    assert cut == {i: 1024 for i in range(4)}
    alone = docs.where("doc_id < 2")
    seen = Counter(t[i : i + 400] for t in (a, b) for i in range(625))
    expected = sum(any(seen[a[s : s + 400]] > 1 for s in range(max(0, i - 399), min(i, 624) + 1)) for i in range(1024))
    assert {r["n_removed"] for r in repeat_cut.cut_repeats(alone).collect()} == {expected}


def test_equal_hashes_are_told_apart_by_bytes(spark, monkeypatch):
    """With hashes that say nothing, results are the same: bytes decide."""
    lib = encode.Encoder(encode.vocabulary())
    texts_ = [b"some words and some more", b"other words"]
    flat_ = np.frombuffer(b"".join(texts_), np.uint8)
    monkeypatch.setattr(encode, "slice_prints", lambda buf, s, e, seed=0: (e - s).astype(np.uint64) * np.uint64(1 - seed) + s.astype(np.uint64) * np.uint64(seed))
    ids, cut = lib.encode_flat(flat_, np.array([0, len(texts_[0]), len(flat_)]))
    assert [ids[a:b].astype("<u4").tobytes() for a, b in zip(cut, cut[1:], strict=False)] == [lib._slow(t.decode()) for t in texts_]
    rng = np.random.default_rng(1)
    text = rng.integers(0, 4, 3000).astype(np.uint8)
    text[2000:2600] = text[100:700]
    seen = Counter(text[i : i + 400].tobytes() for i in range(2601))
    want = [i for i in range(2601) if seen[text[i : i + 400].tobytes()] > 1]
    assert (repeat_cut.refine(text, np.array([0]), np.array([3000]), 400, 100) == want).all() and len(want) >= 402
    real = repeat_cut.window_prints
    monkeypatch.setattr(repeat_cut, "window_prints", lambda buf, width: real(buf, width) & np.uint64(1))
    assert (repeat_cut.refine(text, np.array([0]), np.array([3000]), 400, 100) == want).all()


def test_very_long_texts(spark):
    rng = np.random.default_rng(4)
    word = lambda k: "".join(chr(97 + c) for c in rng.integers(0, 26, k))
    long = " ".join(word(7) for _ in range(400_000))  # 3.2 MB, several pieces
    passage = long[1_500_000:1_500_900]
    docs = spark.createDataFrame([(0, long), (1, passage), (2, "short"), (3, long[:-40])], "doc_id long, text string")
    got = {r["doc_id"]: r for r in repeat_cut.cut_repeats(docs).collect()}
    assert got[0]["n_removed"] == len(long) - 40 and got[1]["n_removed"] == 900 and got[3]["n_removed"] == len(long) - 40 and got[2]["n_removed"] == 0
    one = spark.createDataFrame([(0, long), (1, passage)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in repeat_cut.cut_repeats(one).collect()}
    assert (got[0]["n_removed"], got[0]["n_spans"], got[1]["n_removed"]) == (900, 1, 900)
    near = {r["doc_id"]: r["component_id"] for r in ngram_join.near_groups(docs).collect()}
    assert near == {0: 0, 1: 1, 2: 2, 3: 0}
    tokens = packing.pack_sequences(docs.where("doc_id <> 3")).toPandas()
    ids = np.frombuffer(encode.encoder(encode.vocabulary())._slow(long), "<u4")
    assert tokens[tokens.doc_id == 0]["length"].sum() == len(ids) + 1


@pytest.mark.parametrize("tile", [8, 64])
def test_near_groups_of_large_components(spark, tile):
    """Families of near copies, families near each other and documents in between, with pivots and tiles, by brute force."""
    rng = np.random.default_rng(tile)
    rows, base = [], [f"w{i}" for i in range(40)]
    for family in range(3):
        start = list(base)
        for j in rng.integers(0, 40, 3 * family):
            start[j] = f"f{family}_{j}"
        for _ in range(60):
            words = list(start)
            for j in rng.integers(0, 40, rng.integers(0, 3)):
                words[j] = f"x{rng.integers(0, 50)}"
            rows.append((len(rows), " ".join(words[: rng.integers(30, 41)])))
    rows += [(len(rows) + i, rows[7][1]) for i in range(40)] + [(1000 + i, "") for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    sets = {i: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for i, t in rows}
    comp = {i: i for i in sets}
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])]
    for _ in range(50):
        for a, b in links:
            comp[a] = comp[b] = min(comp[a], comp[b])
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.near_groups(docs, tile=tile).collect()}
    assert got == {i: (len(s), comp[i]) for i, s in sets.items()}


def test_exact_groups_in_batches_by_brute_force(spark, odd):
    rows = [(i, f"Text {i % 7}" if i % 3 else None) for i in range(200)] + [(5, "Text 5"), (5, "Text 5"), (None, "text 1"), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    groups = {}
    for i, t in rows:
        groups.setdefault((t or "").lower(), []).append(-1 if i is None else i)
    want = sorted((-1 if i is None else i, max(groups[(t or "").lower()]), len(groups[(t or "").lower()])) for i, t in rows)
    for batches in (1, 2, 4):
        got = exact_dedup.exact_groups(docs, batches=batches).collect()
        assert sorted((-1 if r["doc_id"] is None else r["doc_id"], -1 if r["keep_id"] is None else r["keep_id"], r["group_size"]) for r in got) == want
        assert sum(r["kept"] for r in got) == len(groups) == exact_dedup.drop_exact_copies(docs, batches=batches).count()


def test_pipeline_by_brute_force(spark):
    """run() on the small tables against plain Python for every stage but the model, whose scores are taken as they are."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = {r["doc_id"]: r for r in docs.collect()}
    model = queries.quality_model(docs, spark.read.parquet(f"{SMALL}/labels.parquet"))
    kept = {r["doc_id"] for r in quality.score(docs, model, ["doc_id"]).collect() if r["score"] >= 0.3}
    last = {}
    for i in sorted(kept):
        last[hashlib.sha256(exact_text(rows[i]["text"]).encode()).digest()] = i
    kept = set(last.values())
    sets = {}
    for i in kept:
        w = exact_text(rows[i]["text"]).split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or ({tuple(w)} if w else set())
    comp = {i: i for i in kept}
    links = [(a, b) for a in kept for b in kept if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])]
    for _ in range(40):
        for a, b in links:
            comp[a] = comp[b] = min(comp[a], comp[b])
    kept = sorted(i for i in kept if comp[i] == i)
    frame = docs.where(F.col("doc_id").isin(kept))
    mixed = Counter(r["doc_id"] for r in source_mix.mixed_documents(frame).collect())
    target = {r["doc_id"]: r for r in source_mix.mix(frame.withColumn("size", source_mix.word_count("text")), size_col="size").collect()}
    assert mixed == Counter({i: r["__times"] for i, r in target.items() if r["__times"]})
    lib = encode.encoder(encode.vocabulary())
    want = Counter()
    for i, n in mixed.items():
        ids = np.frombuffer(lib._slow(rows[i]["text"] or "") + b"\0\0\0\0", "<u4")
        for k, a in enumerate(range(0, len(ids), 2048)):
            want[i, k, a, len(ids[a : a + 2048]), zlib.crc32(ids[a : a + 2048].tobytes())] += n
    got = corpus_pipeline.run(spark, SMALL).toPandas()
    assert Counter(zip(got.doc_id, got.piece, got.start, got.length, got.ids_crc32, strict=True)) == want
    for _, seq in got.groupby("sequence_id"):
        seq = seq.sort_values("offset")
        assert seq["length"].sum() <= 2048 and (seq["offset"] == seq["length"].cumsum() - seq["length"]).all()
    assert got["sequence_id"].nunique() <= packing.lower_bound(got["length"].to_numpy()) + 1
    for _, f in corpus_pipeline.STAGES[:-1]:
        after = f(spark, docs, SMALL)
        assert after.columns == docs.columns


def exact_text(t):
    return (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))


def test_pipeline_stages_on_odd_and_empty_tables(spark, odd, none):
    import corpus_pipeline

    for docs in (odd, none):
        for name, f in corpus_pipeline.STAGES:
            after = f(spark, docs, SMALL)
            assert after.count() <= 3 * len(ROWS), name
            if name != "pack":
                assert after.columns == docs.columns
                docs = after


def by_matching(stream, counts, order):
    """log10 probability of a stream behind `order` line ends, from dicts of symbols by context."""
    total = 0.0
    for i in range(order, len(stream)):
        excluded = set()
        for k in range(order, -1, -1):
            left = {s: c for s, c in counts.get(stream[i - k : i], {}).items() if s not in excluded}
            if stream[i] in left:
                total += np.log10((left[stream[i]] - 0.5) / sum(left.values()))
                break
            if left:
                total += np.log10(0.5 * len(left) / sum(left.values()))
            excluded |= left.keys()
        else:
            total -= np.log10(256 - len(excluded))
    return total


@pytest.mark.parametrize("order, hot", [(5, None), (5, 40), (5, 0), (2, 10)])
def test_language_model_by_brute_force(spark, order, hot):
    rng = np.random.default_rng(5)
    vocabulary = ["".join(chr(97 + c) for c in rng.integers(0, 26, rng.integers(1, 9))) for _ in range(300)]
    rows = [(i, " ".join(vocabulary[int(300 * x * x)] for x in rng.random(rng.integers(0, 60)))) for i in range(80)] + [(80, None), (81, "É unseen? ÿ"), (81, "Zq zq"), (83, "")]
    held = {i for i, _ in rows if i % 5 == 1}
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    words = {i: (t or "").lower().split() for i, t in rows}
    train, counts = Counter(), {}
    streams = lambda t: b"\n" * order + b"".join(w.encode() + b" " for w in (t or "").lower().split()) + b"\n"
    for i, t in rows:
        if i in held:
            continue
        train.update([*words[i], None])
        s = streams(t)
        for at in range(order, len(s)):
            for k in range(order + 1):
                counts.setdefault(s[at - k : at], Counter())[s[at]] += 1
    n = sum(train.values())
    expected = []
    for i, t in rows:
        tokens = [*(t or "").lower().split(), None]
        base = sum(np.log10((train[w] + 0.5) / (n + 0.5 * (len(train) + 1))) for w in tokens)
        expected.append((i, i in held, len(tokens), sum(w in train for w in tokens), n, round(base, 6), round(by_matching(streams(t), counts, order), 6)))
    extra = {} if hot is None else {"hot_codes": hot, "hot_words": 8}
    got = ppm.score_corpus(docs, F.col("doc_id") % 5 == 1, order=order, **extra).collect()
    assert sorted((*r[:5], round(r[5], 6), round(r[6], 6)) for r in got) == sorted(expected)
