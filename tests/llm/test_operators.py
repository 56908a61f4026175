"""Each operator against a plain version, with null, empty, long, tied and repeated rows and clashing extra columns."""

import collections
import glob
import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from traceflow.llm import bpe, common, components, decontaminate, language, licenses, neighbours, ngram_join, sharding, substrings, token_files, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, component string, blobs string, prefix string"
random.seed(11)
VOCAB = ["".join(random.choice("abcdeéß日") for _ in range(random.randint(1, 6))) for _ in range(60)]


def say(n):
    return " ".join(random.choice(VOCAB) for _ in range(n))


BASE = say(60)
LONG = say(9000)
TEXTS = [None, "", " \n ", "a", "A b", BASE, BASE, BASE.replace(" ", "  "), BASE.upper(), BASE + " tail", BASE[:200] + say(3) + BASE[200:], LONG, LONG[5:] + " x", "x" * 300, "x" * 120, "it's <|endoftext|> 12\x1c3 ÀΣ", say(40), say(200)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", "s", None, "c", "b", "p") for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def pairs(texts, n, percent):
    sets = {}
    for i, t in enumerate(texts):
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    degree = collections.Counter()
    for i in sets:
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * len(sets[i] | sets[j]):
                degree[i] += 1
                degree[j] += 1
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), root(i), degree[i]) for i in sets}


@pytest.mark.parametrize(("n", "percent"), [(3, 90), (5, 80)])
def test_join(docs, n, percent):
    got = {r[0]: tuple(r[1:]) for r in ngram_join.join_documents(docs, n, percent).collect()}
    assert got == pairs(TEXTS, n, percent)


def test_join_in_blocks(spark):
    """A component cut into blocks of a few members gives the same links."""
    texts = [" ".join([*[f"w{k}" for k in range(80)], *[f"x{i}{k}" for k in range(i % 5)]]) for i in range(40)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = ngram_join.prefixes(docs, 3, 90).where("n_shingles > 0")
    members = rows.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("n_shingles").alias("n_shingles")).withColumn("component", F.lit(0).cast("long")).drop("digest")
    whole = {(r["a"], r["b"]) for r in ngram_join.verified(members, docs, 3, 90).where("kind = 1").collect()}
    cut = ngram_join.verified(members, docs, 3, 90, block=2).where("kind = 1").groupBy("a").agg(F.sum("b").alias("b")).collect()
    assert whole == {(r["a"], r["b"]) for r in cut}
    assert whole


def test_join_hot_elements(spark, monkeypatch):
    """Elements that many classes hold are met in blocks, with the same links."""
    texts = [" ".join([*[f"w{k}" for k in range(30)], *[f"x{i}_{k}" for k in range(i % 4)]]) for i in range(90)] + [say(40) for _ in range(20)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    real = ngram_join.candidate_components
    monkeypatch.setattr(ngram_join, "candidate_components", lambda g, c, p: real(g, c, p, most=8, share=1))
    got = {r[0]: tuple(r[1:]) for r in ngram_join.join_documents(docs, 3, 80).collect()}
    assert got == pairs(texts, 3, 80)


def test_join_null_ids(spark):
    rows = spark.createDataFrame([(None, "a b c d"), (5, "a b c d"), (None, "a b c d"), (3, "a b c d"), (4, None)], "doc_id long, text string")
    got = sorted(map(tuple, ngram_join.join_documents(rows, 3, 90).collect()), key=str)
    assert got == sorted([(None, 2, None, 0), (None, 2, None, 0), (5, 2, 3, 1), (3, 2, 3, 1), (4, 0, 4, 0)], key=str)


def test_keep_one_with_repeated_ids(spark):
    """Different texts of one id are judged apart; the smallest id of each component stays, nulls last."""
    one, two = "a b c d e f g h", "p q r s t u v w"
    rows = [(2, one, "k"), (2, two, "k"), (2, two, "k"), (1, one, "k"), (None, one, "k"), (None, "z", "k"), (7, None, "k"), (7, "", "k")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, component_id string")
    kept = ngram_join.keep_one_stage(spark, docs, "")
    assert kept.columns == docs.columns
    assert sorted((r[0] or -1, r[1] or "") for r in kept.collect()) == sorted([(1, one), (2, two), (-1, "z"), (7, ""), (7, "")])


def test_join_repeated_ids_and_empty(spark, empty):
    rows = spark.createDataFrame([(1, "a b c d"), (1, "a b c d"), (2, "a b c d")], "doc_id long, text string")
    assert sorted(tuple(r)[:3] for r in ngram_join.join_documents(rows, 3, 90).collect()) == [(1, 2, 1), (2, 2, 1)]
    assert ngram_join.join_documents(empty, 3, 90).count() == 0
    assert [r["doc_id"] for r in ngram_join.keep_one_stage(spark, rows, "").collect()] == [1]


def test_join_gathers_no_growing_side(spark, monkeypatch):
    """Whatever the files' sizes, only the list of frequent elements may be broadcast; the tables of classes, members and edges never are."""
    plans = []

    def seen(df, *more):
        plans.append(df._jdf.queryExecution().sparkPlan().toString())
        return common.materialize(df, *more)

    monkeypatch.setattr(ngram_join, "materialize", seen)
    monkeypatch.setattr(components, "materialize", seen)
    texts = [" ".join([*[f"w{k}" for k in range(60)], *[f"x{i}{k}" for k in range(i % 3)]]) for i in range(12)]
    out = ngram_join.join_documents(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), 3, 80)
    plans.append(out._jdf.queryExecution().sparkPlan().toString())
    gathered = [line for p in plans for line in p.split("\n") if "BroadcastHashJoin" in line or "BroadcastNestedLoopJoin" in line]
    assert sum("SortMergeJoin" in p for p in plans) >= 5
    assert all("BroadcastHashJoin [element#" in line and "LeftOuter, BuildRight" in line for line in gathered)


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 101), (102, 101), (7, 300), (300, 200)]
    random.shuffle(edges)
    got = {r["node"]: r["component"] for r in components.connected_components(spark.createDataFrame(edges, "a long, b long").repartition(4)).collect()}
    assert got == {**{i: 0 for i in range(41)}, 200: 0, 300: 0, 100: 100, 101: 100, 102: 100}


def removed(texts, length):
    first = {}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        for k in range(len(raw) - length + 1):
            first.setdefault(raw[k : k + length], i)
    out = {}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for k in range(len(raw) - length + 1):
            if first[raw[k : k + length]] < i:
                gone[k : k + length] = b"\1" * length
        kept = bytes(c for c, g in zip(raw, gone, strict=True) if not g)
        out[i] = (len(raw), sum(gone), sum(1 for k in range(len(gone)) if gone[k] and not (k and gone[k - 1])), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("length", [50, 64])
def test_substrings(docs, empty, length):
    got = {r[0]: tuple(r[1:]) for r in substrings.digests(docs, length).collect()}
    assert got == removed(TEXTS, length)
    assert substrings.digests(empty).count() == 0


def test_substrings_random(spark):
    texts = ["".join(random.choice("ab") for _ in range(random.randint(0, 400))) for _ in range(60)]
    texts += [t[20:] + u[:70] for t, u in zip(texts, texts[1:], strict=False)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(5)
    assert {r[0]: tuple(r[1:]) for r in substrings.digests(docs).collect()} == removed(texts, 50)


def test_substrings_long_text_in_pieces():
    ids, texts = [1, 2], ["abc" * 100, "z" * 10]
    got = list(substrings.split_long(ids, texts, 50, most=64))
    starts = [at + k for i, raw, at0 in got for d, r, at in zip(i, raw, at0, strict=True) if d == 1 for k in range(max(0, len(r) - 49))]
    assert sorted(starts) == list(range(251))


def test_last_round_decides_by_both_names():
    key, ctx, doc, zero = np.array([5, 5 | 1 << 50, 5, 9], np.uint64), np.array([1, 2, 1, 3], np.uint64), np.arange(4), np.zeros(4, np.int64)
    blob = substrings.pack(key, ctx, doc, zero, zero, zero)
    got = [r for b in substrings.settle(4, 50, True)(substrings.table([(0, substrings.ANCHORS, None, None, blob)])) for r in b.to_pylist()]
    assert [r["doc_id"] for r in got] == [2]  # document 1 shares 48 bits of the key alone
    row = {"doc_id": 7, "row_hash": 0, "text": "q" * 40 + "".join(map(chr, range(33, 99))), "blobs": [np.array([[0, 40]], "<i8").tobytes()]}
    sent = [r["blob"] for b in substrings.windows(4, 50)([pa.RecordBatch.from_pylist([row])]) for r in b.to_pylist() if r["kind"] == substrings.ANCHORS]
    names = [(int(k), int(c)) for blob in sent for k, c in zip(*substrings.unpack(blob)[:2], strict=True)]
    assert len({k for k, _ in names}) == len({c for _, c in names}) == 40
    assert not any(c in (0, k) for k, c in names)


def test_substrings_repeated_and_null_ids(spark):
    """Rows of one id lose their own repeats only; null ids take no part."""
    a, other = "".join(chr(33 + i % 90) for i in range(0, 720, 7)), "q" * 30 + "".join(chr(40 + i % 80) for i in range(0, 400, 3))
    rows = [(1, a), (2, a), (2, other), (2, a), (None, a), (3, other[:60]), (2, "short")]
    got = sorted((r["doc_id"] is None, r["doc_id"], r["n_bytes"], r["n_removed"]) for r in substrings.digests(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r["doc_id"] is not None)
    n, m = len(a), len(other)
    assert got == sorted([(False, 1, n, 0), (False, 2, n, n), (False, 2, n, n), (False, 2, m, 0), (False, 3, 60, 60), (False, 2, 5, 0)])
    rows = spark.createDataFrame([(*r, "x", "y") for r in rows], "doc_id long, text string, __blobs string, whole string")
    kept = substrings.remove_repeats(rows)
    assert kept.columns == rows.columns
    assert sorted(((r[0] or 0), r["text"], r["whole"]) for r in kept.collect()) == sorted([(1, a, "y"), (2, "", "y"), (2, "", "y"), (2, other, "y"), (0, a, "y"), (3, "", "y"), (2, "short", "y")])


def test_equal_values_of_different_names_stay_apart():
    name, ctx, doc = np.array([4, 4, 4, 4], np.uint64), np.array([1, 2, 1, 2], np.uint64), np.array([0, 1, 2, 3])
    assert substrings.first_documents(name, doc, ctx)[0].tolist() == [0, 1, 0, 1]


def test_removed_text_keeps_columns(spark, docs):
    out = substrings.remove_repeats(docs)
    assert out.columns == docs.columns
    assert out.count() == len(TEXTS)


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(bpe.default_path())


def test_bpe(docs, empty, library):
    got = {r[0]: tuple(r[1:]) for r in bpe.round_trip_digests(docs).collect()}
    for i, t in enumerate(TEXTS):
        ids = library.encode(t or "", add_special_tokens=False).ids
        out = library.decode(ids, skip_special_tokens=False)
        assert got[i] == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(out.encode()).hexdigest())
    assert bpe.round_trip_digests(empty).count() == 0


def test_transducer_in_constant_memory(library):
    table = bpe.load_table(bpe.default_path())
    for word in ("ab" * 3000, "".join(random.choice("etaoinshrdl") for _ in range(6000))):
        machine, out, most = bpe.WordTransducer(table), [], 0
        for c in word:
            out += machine.feed(c)
            most = max(most, len(machine.token))
        out += machine.finish()
        assert [table.ids[t] for t in out] == library.encode(word, add_special_tokens=False).ids
        assert most <= 2 * table.lookahead + 4 * table.longest + 2


def test_byte_decoder():
    table = bpe.load_table(bpe.default_path())
    assert bpe.decode(table, bpe.Encoder(table).encode("Héllo wörld"), True) == "héllo wörld "


def test_encode_decode_documents(docs, library):
    back = bpe.decode_documents(bpe.encode_documents(docs))
    got = {r["doc_id"]: r["text"] for r in back.collect()}
    assert got[5] == library.decode(library.encode(BASE, add_special_tokens=False).ids, skip_special_tokens=False)


def test_elias_fano():
    for n in (1, 2, 63, 64, 65, 1000):
        values = np.cumsum([random.choice([0, 0, 1, 5, 3000]) for _ in range(n)])
        fano = token_files.EliasFano.load(token_files.EliasFano.of(values).dump())
        assert [fano.select(i) for i in range(n)] == values.tolist()


def test_token_files(docs, empty, library):
    segments = token_files.write_segments(docs, segment_ids=100)
    got = {r[0]: tuple(r[1:]) for r in token_files.read_documents(segments).collect()}
    start = 0
    for i, t in enumerate(TEXTS):
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 2]
        assert got[i] == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert token_files.read_documents(token_files.write_segments(empty)).count() == 0


def test_sharding(docs, empty):
    rows = sharding.shard_documents(docs, 8).collect()
    assert len(rows) == len(TEXTS)
    by = collections.defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r["slot"])
        assert r["size"] == len((TEXTS[r["doc_id"]] or "").encode()) + 1
        assert r["text_crc32"] == zlib.crc32((TEXTS[r["doc_id"]] or "").encode())
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    assert len({r["shard"] for r in rows if r["doc_id"] in (5, 6)}) == 1
    assert sharding.shard_documents(empty).count() == 0


def test_differencing_levels(spark):
    groups = spark.createDataFrame([(str(i), (i * 7919) % 1000 + 1) for i in range(500)], "item string, size long")
    sums = collections.Counter()
    sizes = {r["item"]: r["size"] for r in groups.collect()}
    for r in sharding.assign(groups, 8, bucket=40).collect():
        sums[r["shard"]] += sizes[r["item"]]
    assert sum(sums.values()) == sum(sizes.values())
    assert max(sums.values()) - min(sums.values()) < 20


def test_neighbours(spark):
    rng = np.random.default_rng(3)
    v = rng.normal(size=(900, 16)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    v[300:420] = v[5]
    rows = [(i, [float(x) for x in v[i]]) for i in range(900)] + [(2000, None), (2020, [0.0] * 16), (2040, [float("nan")] * 16), (2060, [None] * 16)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = collections.defaultdict(list)
    for r in neighbours.search(df, df.where("vec_id % 20 = 0"), shard_rows=300).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    hits = 0
    for q in range(0, 900, 20):
        s = v.astype(np.float64) @ v[q].astype(np.float64)
        s[q] = -9
        best = np.lexsort((np.arange(900), -s))[:20]
        assert len(got[q]) == 20
        hits += len({i for i, _ in got[q]} & set(best.tolist()))
    assert hits / (45 * 20) >= 0.9
    assert [i for i, _ in got[320]] == [5, *range(300, 319)]
    assert not {2000, 2020, 2040, 2060} & set(got)
    again = neighbours.search(df, df.where("vec_id % 20 = 0"), shard_rows=300, block=10)  # several blocks of queries meet each shard
    assert {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in again.collect()} == {(q, k + 1): x for q, xs in got.items() for k, x in enumerate(xs)}
    none = df.where("vec_id < 0")
    assert neighbours.search(none, none).count() == 0 and neighbours.search(df, none).count() == 0


def test_neighbour_work_grows_with_rows():
    """A query visits twelve shards at most up to 786,432 nodes; a larger shard still finds the nearest, each query by itself."""
    assert [-(-n // neighbours.shard_size(n)) for n in (1, 4096, 50_000, 513_000, 786_432)] == [1, 1, 12, 12, 12]
    rng = np.random.default_rng(4)
    v = rng.normal(size=(6000, 24)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    g = neighbours.Graph(v, neighbours.build(v))
    ids = g.search(v[:100], 200)[0][:, :20]
    best = np.argsort(-(v[:100] @ v.T), axis=1)[:, :20]
    assert np.mean([len(set(a) & set(b)) / 20 for a, b in zip(ids.tolist(), best.tolist(), strict=True)]) >= 0.95
    assert (np.concatenate([g.search(v[i : i + 1], 200)[0][:, :20] for i in range(10)]) == ids[:10]).all()


def _recall(rows, v: np.ndarray, top: int = 20) -> float:
    """The share of the true `top` of every 20th vector, itself left out, that was found."""
    got = collections.defaultdict(set)
    for r in rows:
        got[r["query_id"]].add(r["vec_id"])
    s = v[::20] @ v.T
    s[np.arange(len(s)), np.arange(len(s)) * 20] = -9
    return float(np.mean([len(got[20 * q] & set(best)) / top for q, best in enumerate(np.argsort(-s, axis=1)[:, :top].tolist())]))


def _stored(spark, tag: str) -> set[str]:
    return set(glob.glob(f"{common.shared_root(spark).removeprefix('file://')}/{tag}-*"))


def test_neighbour_graphs_hold_more_than_a_shard(spark):
    """Some 9,000 nodes are one graph, tied in three slices; before, they were three graphs and a query visited each."""
    v = np.random.default_rng(5).normal(size=(9000, 8)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    df = spark.createDataFrame([(i, x) for i, x in enumerate(v.tolist())], "vec_id long, embedding array<float>")
    before = _stored(spark, "graphs")
    assert _recall(neighbours.search(df, df.where("vec_id % 20 = 0")).collect(), v) >= 0.95
    (made,) = _stored(spark, "graphs") - before
    assert spark.read.parquet(made).count() == 1
    sizes = neighbours.level_sizes(3000)
    parts = [neighbours.tie(v[:3000], sizes, a, min(3000, a + 1024)) for a in range(0, 3000, 1024)]
    whole = neighbours.build(v[:3000])
    assert all((a == b).all() for a, b in zip(neighbours.close(v[:3000], [np.concatenate(x) for x in zip(*parts, strict=True)]), whole, strict=True))


def test_neighbour_width():
    """On vectors without any structure a fixed beam finds too few; it is widened until the share is reached."""
    v = np.random.default_rng(8).normal(size=(12_000, 64)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    q, v = v[:160], v[160:]
    g = neighbours.Graph(v, neighbours.build(v))
    best = np.argsort(-(q[32:] @ v.T), axis=1)[:, :20]
    share = lambda width: np.mean([len(set(a) & set(b)) / 20 for a, b in zip(g.search(q[32:], width)[0][:, :20].tolist(), best.tolist(), strict=True)])
    wide = g.enough(q[:32], 50, 20)
    assert share(50) < 0.9 < share(wide) and wide > 50
    assert g.enough(q[:0], 50, 20) == 50


def test_neighbour_cells(spark):
    """Where near vectors lie together, a query visits few of the cells; where they do not, as many as the sample of queries needs."""
    rng = np.random.default_rng(6)
    for spread, least, most in ((0.05, 1, 4), (9.0, 5, 18)):
        v = (np.repeat(rng.normal(size=(9, 16)), 133, axis=0) + spread * rng.normal(size=(9 * 133, 16))).astype(np.float32)
        v /= np.linalg.norm(v, axis=1, keepdims=True)
        df = spark.createDataFrame([(i, x) for i, x in enumerate(v.tolist())], "vec_id long, embedding array<float>")
        nodes = df.selectExpr("embedding", "16 as dim")
        asked = df.where("vec_id % 20 = 0").selectExpr("vec_id as query_id", "embedding", "16 as dim")
        assert least <= neighbours._visits(nodes, asked, {16: neighbours.Cells(v, 18)}, 20)[16] <= most
        assert _recall(neighbours.search(df, df.where("vec_id % 20 = 0"), shard_rows=100).collect(), v) >= 0.9


def test_language(spark, empty):
    words = {"xx": ["alpha", "beta", "gamma"], "yy": ["ñandú", "çava", "über"]}
    rows = [(i, " ".join(random.choice(words[k]) for _ in range(20)), k) for i, k in enumerate(["xx", "yy"] * 20)] + [(90, None, "xx"), (91, "12 !!", "yy"), (92, "alpha", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    trees = language.train(docs)
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identify(docs, trees).collect()}
    assert all(got[i][0] == k for i, _, k in rows[:40])
    assert got[90] == got[91] == ("und", 0.0)
    assert got[92][0] == "xx"
    assert all(0 <= s <= 1 for _, s in got.values())
    assert language.identify(empty, trees).count() == 0
    assert language.train(empty) == {}


def test_code_lengths_are_probabilities():
    tree = language.ByteTree(collections.Counter({"abab": 3, "abc": 1}))
    seen = tree.next[b" "]
    assert sum(2 ** -tree.bits(b" ", b) for b in seen) < 1
    assert tree.bits(b" a", ord("b")) < tree.bits(b" a", ord("c"))


def test_toxicity(spark, empty):
    fine = [say(30) + ". " + say(20) for _ in range(120)]
    rows = [(i, t + (". you vile creature, " + say(4) if i % 4 == 0 else "")) for i, t in enumerate(fine)] + [(500, None), (501, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(120)], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    got = {r["doc_id"]: r for r in toxicity.score(docs, model, located=True).collect()}
    assert all((got[i]["score"] >= 0.3) == (i % 4 == 0) for i in range(120))
    assert "vile creature" in " ".join(got[0]["sentences"])
    assert got[500]["score"] == got[501]["score"] == 0
    assert toxicity.train(docs, labels.where("toxic = 0")).document("vile") < 0.3
    assert toxicity.score(empty, model).count() == 0


def test_length_alone_is_not_toxic(spark, tmp_path):
    fine = [say(30) + ". " + say(20) for _ in range(120)]
    texts = [t + (". you vile creature, " + say(4) if i % 4 == 0 else "") for i, t in enumerate(fine)]
    clean = ". ".join(say(8) for _ in range(10_000))
    rows = [*enumerate(texts), (900, clean), (901, clean + ". you vile creature, " + say(4))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(120)], "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    got = {r["doc_id"]: (r["score"], r["predicted"]) for r in toxicity.op5_toxicity(spark, str(tmp_path)).collect()}
    assert got[900] == (0, 0)
    assert got[901][1] == 1
    kept = {r["doc_id"] for r in toxicity.filter_stage(spark, docs, str(tmp_path)).collect()}
    assert kept == {i for i in range(120) if i % 4} | {900}


def plain_distance(p, t):
    prev = [0] * (len(t) + 1)
    for i, c in enumerate(p, 1):
        cur = [i]
        for j, x in enumerate(t, 1):
            cur.append(min(prev[j] + 1, cur[-1] + 1, prev[j - 1] + (c != x)))
        prev = cur
    return min(prev)


def test_decontamination(spark, docs, empty):
    item = say(45)
    near = item[:50] + "q" + item[50:120] + item[121:]
    rows = [(1, "x " + item + " y"), (2, near), (3, say(80)), (4, None), (5, item[: len(item) // 2]), (6, say(30) + "\n\n" + item.replace(" ", "  "))]
    texts = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame([(7, item), (8, None), (9, ""), (10, item)], "item_id long, text string")
    for size, most in ((4 << 20, 16), (1, 16), (1, 1)):
        got = {r["doc_id"]: r["item_ids"] for r in decontaminate.find_items(texts, bench, block_bytes=size, most_blocks=most).collect()}
        assert {k: sorted(v) for k, v in got.items()} == {1: [7, 10], 2: [7, 10], 3: [], 4: [], 5: [], 6: [7, 10]}
    assert decontaminate.find_items(empty, bench).count() == 0
    assert all(not r["item_ids"] for r in decontaminate.find_items(texts, bench.where("item_id = 8")).collect())


def test_decontamination_against_distances(spark, tmp_path):
    """Every item within its budget of a passage is found, and no other; rows with repeated and null ids each get their own answer, in one block or many."""
    items = [(i, say(random.randint(1, 30))) for i in range(12)] + [(50, "x"), (51, "")]
    texts = []
    for k in range(40):
        _, t = items[k % 12]
        cut = list(t)
        for _ in range(k // 8):
            at = random.randrange(len(cut))
            cut[at] = random.choice(["", "z", cut[at] + "q"])
        texts.append((random.choice([1, 2, 3, None]) if k % 5 == 0 else 100 + k, say(6) + " " + "".join(cut) + " " + say(6)))
    texts += [(None, None), (1, "")]
    docs, bench = spark.createDataFrame(texts, "doc_id long, text string").coalesce(2), spark.createDataFrame(items, "item_id long, text string")

    def plain(text):
        body, out = decontaminate.normal(text), []
        for i, t in items:
            t = decontaminate.normal(t)
            if t:
                d = plain_distance(t, body)
                if d <= decontaminate.budget(len(t)):
                    out.append((i, d))
        return out

    want = sorted((i is None, i or 0, plain(t)) for i, t in texts)
    assert any(h for *_, h in want) and not all(h for *_, h in want)
    for size in (4 << 20, 300):
        rows = decontaminate.find_items(docs, bench, block_bytes=size).collect()
        assert sorted((r[0] is None, r[0] or 0, sorted(zip(r[1], r[2], strict=True))) for r in rows) == want
    bench.write.parquet(str(tmp_path / "benchmark.parquet"))
    kept = decontaminate.filter_stage(spark, docs, str(tmp_path)).collect()
    assert sorted((r[0] is None, r[0] or 0, r[1] or "") for r in kept) == sorted((i is None, i or 0, t or "") for i, t in texts if not plain(t))


def test_distance():
    for _ in range(300):
        p = "".join(random.choice("abc") for _ in range(random.randint(1, 20)))
        t = "".join(random.choice("abc") for _ in range(random.randint(0, 30)))
        assert decontaminate.best_match(p, t)[0] == plain_distance(p, t)


def test_licenses(spark, empty):
    rows = [(1, say(30) + "\nReleased under the MIT License.\n" + say(10)), (2, licenses.TEMPLATES["Apache-2.0-header"].upper()), (3, say(50)), (4, None), (5, ""), (6, "Licensed under CC BY-NC 4.0.")]
    got = {r["doc_id"]: r["licenses"] for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1] == ["MIT"]
    assert "Apache-2.0-header" in got[2]
    assert got[3] == got[4] == got[5] == []
    assert got[6] == ["CC-BY-NC-4.0"]
    assert licenses.scan(empty).count() == 0


def test_licenses_without_templates(spark):
    rows = spark.createDataFrame([(1, "Released under the MIT License."), (1, None), (None, "x")], "doc_id long, text string")
    assert [list(r["licenses"]) for r in licenses.scan(rows, {}).collect()] == [[], [], []]
    assert sum(len(r["licenses"]) for r in licenses.scan(rows, {"none": "", "dots": "...", "mit": "released under the mit license"}).collect()) == 1


def test_licenses_against_plain_coverage():
    """Coverage against patience alignment of every whole text with every template: what the scanner looks at is enough to find each."""
    scanner = licenses.Scanner(licenses.TEMPLATES, 80)
    for name, text in licenses.TEMPLATES.items():
        body = licenses.words(text)
        for share in (0, 0.1, 0.5):
            kept = [w for w in body if random.random() >= share]
            whole = licenses.words(say(40)) + kept + licenses.words(say(40))
            found = dict(scanner.find(" ".join(whole)))
            plain = {t.name for t in scanner.templates if len(licenses.align(t.words, whole)) >= t.need}
            assert plain <= set(found), (name, share)
            if share == 0:
                assert found[name] == 1.0
            assert all(c >= 0.8 for c in found.values())


def test_patience():
    assert licenses.rising([3, 1, 2, 5, 4]) in ([1, 2, 4], [1, 2, 3])
    assert licenses.align(list("abcxdef"), list("abcydef")) == [(0, 0), (1, 1), (2, 2), (4, 4), (5, 5), (6, 6)]


def test_maybe_in(spark):
    from traceflow.llm.common import maybe_in

    ids = spark.range(0, 3000, 3).select(F.col("id").alias("k"))
    rows = spark.range(-3000, 6000).select("id", maybe_in(ids, "k")("id").alias("hit")).toPandas()
    inside = rows["id"].between(0, 2999) & (rows["id"] % 3 == 0)
    assert rows["hit"][inside].all() and rows["hit"][~inside].mean() < 0.05
    none = maybe_in(ids.where("k < 0"), "k")
    assert spark.range(50).where(none("id")).count() == 0
    assert spark.createDataFrame([(None,), (6,)], "id long").where(maybe_in(ids, "k")("id")).where("id = 6").count() == 1


def test_every_code_point_encodes_as_in_the_library(library):
    """Characters that one side's Unicode tables know and the other's do not are no difference."""
    encoder = bpe.Encoder(bpe.load_table(bpe.default_path()))
    for c in [*range(0xD800), *range(0xE000, 0x20000, 3)]:
        text = "a" + chr(c) + "b"
        assert encoder.encode(text) == library.encode(text, add_special_tokens=False).ids, hex(c)


def test_token_files_with_null_ids(spark, library):
    rows = [(None, "x"), (5, "some words"), (-3, ""), (None, None), (5, "a")]
    got = [tuple(r) for r in token_files.read_documents(token_files.write_segments(spark.createDataFrame(rows, "doc_id long, text string").repartition(2))).orderBy("start").collect()]
    assert [r[0] for r in got] == [None, None, -3, 5, 5]
    ids = [[*library.encode(t or "", add_special_tokens=False).ids, 2] for t in (None, "x", "", "a", "some words")]
    assert [r[2] for r in got] == [len(i) for i in ids]
    assert [r[1] for r in got] == [sum(len(i) for i in ids[:k]) for k in range(5)]


def test_language_against_a_plain_coder(spark):
    """Code lengths by method C, counted again from the words, give the same decision and share; numbers are no letters."""
    import math

    words = {"xx": ["alpha", "beta", "gamma"], "yy": ["ñandú", "çava", "über"]}
    rows = [(i, " ".join(random.choice(words[k]) for _ in range(12)), k) for i, k in enumerate(["xx", "yy"] * 15)]
    trees = language.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))

    def bits(lang, text):
        seen = collections.Counter()
        for _, t, k in rows:
            if k == lang:
                for w in t.lower().split():
                    raw = b" " + w.encode() + b" "
                    for i in range(1, len(raw)):
                        for k2 in range(min(i, 4) + 1):
                            seen[raw[i - k2 : i], raw[i]] += 1
        total = 0.0
        for w in text.lower().split():
            raw = b" " + w.encode() + b" "
            for i in range(1, len(raw)):
                for k2 in range(min(i, 4), -1, -1):
                    ctx = raw[i - k2 : i]
                    after = {b: n for (c, b), n in seen.items() if c == ctx}
                    if not after:
                        continue
                    whole = sum(after.values()) + len(after)
                    if raw[i] in after:
                        total -= math.log2(after[raw[i]] / whole)
                        break
                    total -= math.log2(len(after) / whole)
                else:
                    total += 8
        return total

    scorer = language.Scorer(trees)
    for text in ("alpha bet", "über gamma zz", "ñ", "alphaüber"):
        cost = {k: bits(k, text) for k in words}
        lang, share = scorer.score(text)
        assert lang == min(sorted(cost), key=cost.get)
        per = {k: 2 ** (-(c - min(cost.values())) / len(text.split())) for k, c in cost.items()}
        assert abs(share - 1 / sum(per.values())) < 1e-9
    assert [scorer.score(t) for t in ("²½", "①", "12 _!", "", None)] == [("und", 0.0)] * 5


def test_words_rarely_ask_the_large_class(monkeypatch):
    """Words are runs of letters whatever stands around them; the slow class is asked for mixed pieces only."""
    import sys

    every = [chr(c) for c in range(sys.maxunicode + 1) if not 0xD800 <= c < 0xE000]
    assert [c for c in every if language.words_of(c)] == [c for c in every if any(x.isalpha() for x in c.lower())]
    text = "alpha, x²beta_gamma\x1c①ñandú-Über 12! \u2028É"
    assert language.words_of(text) == language.WORDS.findall(text.lower())
    monkeypatch.setattr(language, "WORDS", None)
    assert language.words_of("Alpha, it's 12 über É") == ["alpha", "it", "s", "über", "é"]


def plain_score(model, text):
    """Noisy-or over sentences with a sign, each against a sentence without any."""
    left, quiet = 1.0, 1 + np.exp(model.bias)
    for s in toxicity.sentences(text or ""):
        z = model.bias + sum(model.weights.get(f, 0.0) for f in toxicity.features(s))
        if z > model.bias:
            left *= quiet / (1 + np.exp(z))
    return 1 - left


def test_toxicity_against_plain_scores(spark):
    texts = [say(20) + ". " + say(9) + (". you vile creature, " + say(4) if i % 4 == 0 else "") for i in range(80)]
    docs = spark.createDataFrame([*enumerate(texts), (None, "vile"), (3, None), (3, texts[4])], "doc_id long, text string")
    model = toxicity.train(docs.where("doc_id is not null and text is not null"), spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(80)], "doc_id long, toxic int"))
    got = sorted((r["doc_id"] is None, r["doc_id"] or 0, round(r["score"], 9)) for r in toxicity.score(docs, model).collect())
    assert got == sorted((i is None, i or 0, round(float(plain_score(model, t)), 9)) for i, t in [*enumerate(texts), (None, "vile"), (3, None), (3, texts[4])])


def test_pipeline_against_plain_versions(spark, tmp_path, library):
    """All five stages on null, empty, toxic, near-equal, overlapping and contaminated texts, repeated and null ids, and extra columns of clashing names."""
    import corpus_pipeline

    item = say(40)
    passage = " ".join(f"u{k}v" for k in range(30))
    base = [f"{say(25)}. {say(10)}" for _ in range(40)]
    texts = [t + (". you vile creature, " + say(3) if i % 4 == 0 else "") for i, t in enumerate(base)]
    texts += [base[1], base[1] + " tail", say(5) + " " + passage + " " + say(9), say(8) + " " + passage, "x " + item[:60] + "q" + item[60:] + " y", None, "", "a b"]
    rows = [(i, t) for i, t in enumerate(texts)] + [(3, texts[3]), (5, say(30)), (None, say(12))]
    docs = spark.createDataFrame([(i, t, "en", "s", 1, "c", "b", "p") for i, t in rows], SCHEMA).repartition(3)
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(40)], "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, item), (2, None)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    d = str(tmp_path)
    model = toxicity._trained(spark, spark.read.parquet(f"{d}/documents.parquet"), d)
    now = [(i, t) for i, t in rows if plain_score(model, t) < 0.3]
    assert len(now) < len(rows)
    now = sorted(set(now), key=lambda r: (r[0] is None, r[0] or 0, r[1] or ""))
    roots = pairs([t for _, t in now], 5, 80)
    now = [r for k, r in enumerate(now) if roots[k][1] == k]
    first: dict = {}
    for i, t in now:
        raw = (t or "").encode()
        for k in range(len(raw) - 49):
            if i is not None:
                first[raw[k : k + 50]] = min(i, first.get(raw[k : k + 50], i))
    cut = []
    for i, t in now:
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for k in range(len(raw) - 49):
            if i is not None and first[raw[k : k + 50]] < i:
                gone[k : k + 50] = b"\1" * 50
        cut.append((i, None if t is None else bytes(c for c, g in zip(raw, gone, strict=True) if not g).decode("utf-8", "ignore")))
    assert cut != now
    held = decontaminate.normal(item)
    left = [(i, t) for i, t in cut if plain_distance(held, decontaminate.normal(t)) > decontaminate.budget(len(held))]
    assert len(left) < len(cut)
    want = []
    for i, t in left:
        ids = library.encode(t or "", add_special_tokens=False).ids
        out = library.decode(ids, skip_special_tokens=False)
        want.append((str(i), len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(out.encode()).hexdigest()))
    got = [(str(r["doc_id"]), r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, d).collect()]
    assert sorted(got) == sorted(want)
