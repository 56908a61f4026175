"""Operators, rewrites and their legality on small streams."""

import os
import random

import pytest
from pyspark.sql import functions as F

from traceflow.flow import Graph, GraphError, interleave, micros
from traceflow.functions.aggregates import Agg, count, mean, total
from traceflow.functions.types import BitField, EnumType, RecordType, ScatteredBits, codec, operator
from traceflow.operators import bounded, index, lookback, order, relational
from traceflow.plans import capacity, ir, optimize
from traceflow.sources import records


@pytest.fixture(scope="module")
def stream(spark):
    rng = random.Random(5)
    t, rows = 0, []
    for i in range(400):
        t += rng.choice([0, 1, 3, 10])
        rows.append((t, i, rng.randrange(7), rng.choice("ab"), float(rng.randrange(100)) if rng.random() > 0.05 else None))
    return spark.createDataFrame(rows, "__t long, __pos long, vci long, kind string, len double").repartition(3)


def flow(df):
    return Graph().source(df)


def run(f, optimized=True):
    return sorted(map(repr, f.to("out").graph.run(optimized)["out"].collect()))


def test_split_counts_total(stream):
    assert flow(stream).split("vci").fold(n=count()).unsplit().fold(n=total("n")).to("x").graph.run()["x"].first()["n"] == 400


def test_repeated_split_is_one_split(stream):
    assert run(flow(stream).split("vci").split("kind").fold(n=count())) == run(flow(stream).split("vci", "kind").fold(n=count()))


def test_partial_unsplit_regroups(stream):
    assert run(flow(stream).split("vci", "kind").fold(n=count()).unsplit("vci").fold(n=total("n"))) == run(flow(stream).split("kind").fold(n=count()))


def test_fixed_windows_partition_the_stream(stream):
    for w in ({"span": 37}, {"rows": 9}, {"until": "kind = 'a'"}):
        df = flow(stream).tumble(**w).fold(n=count()).to("x").graph.run()["x"]
        assert df.agg(F.sum("n")).first()[0] == 400


def test_moving_equals_normal(stream):
    def of(form):
        return run(flow(stream).glide(rows=10, form=form).fold(p=Agg("max", "__pos"), n=Agg("count", "len"), s=total("CAST(len AS BIGINT)")))

    assert of("normal") == of("moving")
    assert len(of("normal")) == 391


def test_window_across_blocks(stream):
    near = order.with_halo_rows(stream, 10, 16)
    assert near.where("__home").count() == 400
    assert near.count() > 400
    with pytest.raises(ValueError, match="block"):
        order.with_halo_rows(stream, 10, 5)


def test_span_windows_by_plain_loop(stream):
    rows = sorted((r["__t"], r["__pos"]) for r in stream.collect())
    want = sorted((p, sum(t - 50 < u <= t for u, _ in rows)) for t, p in rows)
    got = flow(stream).glide(span=50).fold(p=Agg("max", "__pos"), n=count()).to("x").graph.run()["x"].collect()
    # records of one time see each other
    assert sorted((r["n"]) for r in got) == sorted(n for _, n in want)


@pytest.mark.parametrize("impl", ["hash", "loop"])
@pytest.mark.parametrize("block", [20, 64])
def test_pairs(stream, impl, block):
    rows = [(r["__pos"], r["vci"]) for r in stream.collect()]
    want = sorted((a, b) for a, x in rows for b, y in rows if 0 < a - b <= 20 and x == y)
    emit = {"a": "now.__pos", "b": "then.__pos"}
    df = lookback.pairs_hash(stream, "vci", 20, emit, block) if impl == "hash" else lookback.pairs_loop(stream, lambda n, t: n["vci"] == t["vci"], 20, emit, block)
    assert sorted(map(tuple, df.collect())) == want
    assert {a for a, _ in want} == {r["__pos"] for r in lookback.semi(stream, "vci", 20).collect()}
    assert lookback.semi(stream, "vci", 20).count() + lookback.anti(stream, "vci", 20).count() == 400


@pytest.fixture(scope="module")
def sparse(spark):
    """Positions over several blocks of 10,000, of which the filter kind = 'a' leaves one in nine or so."""
    rng = random.Random(8)
    rows = [(3 * i, i, rng.randrange(40), rng.choice("abcdefghi"), float(i % 50)) for i in range(25_000)]
    return spark.createDataFrame(rows, "__t long, __pos long, vci long, kind string, len double").repartition(4).cache()


def shapes(df):
    """Streams with gaps in their positions, and their records (position, vci) in order."""
    rows = sorted((r["__pos"], r["vci"], r["kind"]) for r in df.collect())
    kept = [(p, v) for p, v, k in rows if k == "a"]
    yield flow(df).keep("kind = 'a'"), kept
    last = {}
    for p, v, _ in rows:
        last[p // 30, v] = p
    folded = flow(df).split("vci").tumble(span=90).fold(n=count()).unsplit().pick("vci", "n")
    yield folded, sorted((p, v) for (_, v), p in last.items())
    f = flow(df)
    yield interleave(f.keep("kind = 'a'").pick("vci", b="0"), f.keep("kind < 'c'").pick("vci", b="1")), sorted(kept + [(p, v) for p, v, k in rows if k < "c"])


def test_count_windows_over_gaps(sparse):
    for f, want in shapes(sparse):
        got = f.glide(rows=100).fold(p=Agg("max", "__pos"), first=Agg("min", "__pos"), n=count()).to("x").graph.run()["x"].collect()
        assert sorted(map(tuple, got)) == [(want[i][0], want[i - 99][0], 100) for i in range(99, len(want))]
        got = f.tumble(rows=100).fold(n=count(), p=Agg("min", "__pos")).to("x").graph.run()["x"].collect()
        assert sorted((r["p"], r["n"]) for r in got) == [(want[i][0], min(100, len(want) - i)) for i in range(0, len(want), 100)]


def test_lookback_over_gaps(sparse):
    for f, want in list(shapes(sparse))[:2]:
        for rows in (10, 20):
            pairs = sorted((want[i][0], want[j][0]) for i in range(len(want)) for j in range(max(0, i - rows), i) if want[i][1] == want[j][1])
            for impl in ("hash", "loop", "auto"):
                got = f.lookback("vci", rows, how="pairs", emit={"a": "now.__pos", "b": "then.__pos"}, impl=impl).to("x").graph.run()["x"].collect()
                assert sorted(map(tuple, got)) == pairs
            hit = {a for a, _ in pairs}
            for how in ("semi", "anti"):
                got = f.lookback("vci", rows, how=how).pick(p="__pos").to("x").graph.run()["x"].collect()
                assert sorted(r["p"] for r in got) == [p for p, _ in want if (p in hit) is (how == "semi")]


def test_chooser():
    assert lookback.choose(1000, True) == "hash"
    assert lookback.choose(3, True) == lookback.choose(1000, False) == "loop"


def test_positions_and_prefix_sums(stream):
    shuffled = stream.drop("__pos").withColumn("id", F.monotonically_increasing_id())
    got = order.with_position(shuffled, ["__t", "id"], F.floor(F.col("__t") / 10))
    assert sorted(r["__pos"] for r in got.collect()) == list(range(400))
    total_ = order.prefix_sum(stream, F.lit(1), "c", block=33)
    assert all(r["c"] == r["__pos"] + 1 for r in total_.collect())
    ranks = order.as_of_rank(stream, stream.where("kind = 'a'"), "seen", block=50).orderBy("__pos").collect()
    seen = 0
    for r in ranks:
        assert r["seen"] == seen
        seen += r["kind"] == "a"


def test_interleave(stream):
    f = flow(stream)
    one = interleave(f.keep("kind = 'a'").pick("len"), f.keep("kind = 'b'").pick("len")).fold(n=count())
    assert one.to("x").graph.run()["x"].first()["n"] == 400
    f = flow(stream)
    both = interleave(f.keep("vci < 5").pick("len"), f.keep("vci > 2").pick("len"))
    df = both.to("x").graph.run(optimize=False)["x"]
    assert df.count() == stream.where("vci < 5").count() + stream.where("vci > 2").count()
    assert df._jdf.queryExecution().executedPlan().toString().count("Scan") <= 1
    with pytest.raises(GraphError, match="one type"):
        interleave(f.pick("len"), f.pick("vci"))


def test_rewrites_keep_results(stream):
    rng = random.Random(9)
    steps = [
        lambda f: f.keep("len > 20", "len > 5"),
        lambda f: f.keep("vci = 3 OR vci > 4"),
        lambda f: f.keep("kind = 'a'"),
        lambda f: f.split("vci"),
        lambda f: f.split("kind"),
        lambda f: f.pick("len", "vci", "kind"),
    ]
    windows = [lambda f: f.tumble(span=40), lambda f: f.tumble(span=40, empty="keep"), lambda f: f.tumble(rows=7), lambda f: f.tumble(until="kind = 'b'"), lambda f: f]
    for _ in range(25):
        f = flow(stream)
        for s in rng.sample(steps, rng.randint(1, 4)):
            f = s(f)
        f = rng.choice(windows)(f)
        for s in rng.sample(steps[:3], rng.randint(0, 2)):
            f = s(f)
        f = f.fold(n=count(), s=total("CAST(len AS BIGINT)"))
        assert run(f) == run(f, False), ir.show(f.node)


def test_filters_stop_where_they_must(stream):
    for window, moves in (({"span": 10}, True), ({"span": 10, "empty": "keep"}, False), ({"rows": 5}, False), ({"until": "kind = 'a'"}, False)):
        top, trace = optimize.rewrite(flow(stream).tumble(**window).keep("len > 3").fold(n=count()).node)
        assert ("filter before tumble" in trace) is moves


def test_predicates():
    assert optimize.minimize(("v > 5", "v > 7", "v < 9", "v < 20")) == ("v > 7", "v < 9")
    assert optimize.minimize(("v > 5", "v < 3")) == ("FALSE",)
    assert optimize.minimize(("v >= 5", "v <= 5")) == ("v = 5",)
    assert optimize.ordered(("f(x) > 1", "v = 3")) == ("f(x) > 1", "v = 3")  # a term that may raise stays in place
    assert optimize.ordered(("v > 1", "w = 3")) == ("w = 3", "v > 1")


def test_equal_operators_are_one_node(stream):
    f = flow(stream)
    a, b = f.keep("len > 3").split("vci").fold(n=count()), f.keep("len > 3").split("vci").fold(n=count())
    a.to("a")
    b.to("b")
    assert a.node == b.node
    assert f.graph.size() == 4


def test_shared_pass_is_one_scan(spark, stream, tmp_path):
    stream.write.parquet(str(tmp_path / "s"))
    f = Graph().source(spark.read.parquet(str(tmp_path / "s")))
    f.fold(n=count()).to("all")
    f.keep("kind = 'a'").split("vci").fold(n=count(), m=mean("len")).to("by")
    df = f.graph.shared()
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 1
    assert df.where("result = 'all'").first()["measures"]["n"] == 400
    assert df.where("result = 'by'").count() == 7


def test_index(stream):
    ix = index.SparseIndex.build(stream, 64 * 16)
    rng = random.Random(2)
    for _ in range(6):
        lo = rng.randrange(-5, 1500)
        hi = lo + rng.randrange(300)
        assert sorted(map(repr, ix.scan(stream, lo, hi).collect())) == sorted(map(repr, index.scan(stream, lo, hi).collect()))


def test_bounded_buffers(stream):
    rows = sorted((r["__t"], r["__pos"], r["kind"]) for r in stream.collect())
    kept, held = {}, {"a": [], "b": []}
    for t, p, k in rows:
        held[k] = [u for u in held[k] if u > t - 60]
        kept[p] = len(held[k]) < 5
        if kept[p]:
            held[k].append(t)
    assert {r["__pos"]: r["kept"] for r in bounded.moving(stream, 60, 5, ("kind",)).collect()} == kept
    assert bounded.moving(stream, 60, 10_000).where("NOT kept").count() == 0


def test_capacity(stream):
    f = flow(stream)
    f.split("vci").fold(n=count()).to("a")
    f.split("__t").fold(n=count()).to("b")
    report = {(r["operator"], r["detail"]): r for r in capacity.estimate(f.graph).collect()}
    assert report["split", "vci"]["state_rows"] == 7
    assert report["split", "__t"]["verdict"] == "misuse"
    assert f.graph.warnings
    assert dict(capacity.rank(f.graph)) == {"a": 2, "b": 2}
    assert list(f.graph.without("b").results) == ["a"]


def test_errors(stream):
    g = Graph()
    f = g.source(stream)
    with pytest.raises(GraphError, match="exactly one source"):
        g.source(stream)
    with pytest.raises(GraphError, match="needs a result"):
        g.run()
    with pytest.raises(GraphError, match="not split"):
        f.unsplit("vci")
    with pytest.raises(GraphError, match="exactly one of"):
        f.tumble()


def test_types(spark):
    df = spark.createDataFrame([(0xAB, 0xC5, 1), (0x30, 0x10, 2)], "b0 int, b1 int, code int")
    kind = EnumType("kind", (("x", 1), ("y", 2)))
    t = RecordType("t", (("b0", "int"),), derived=(BitField("hi", "b0", 4, 4), ScatteredBits("id", (("b0", 2, 6), ("b1", 4, 4)))))
    child = RecordType("c", (("z", "int"),), parent=t, when="hi = 3", computed=(("z", "id + 1"),))
    assert [(r["hi"], r["id"]) for r in t.view(df).collect()] == [(10, (0xAB >> 2) << 4 | 0xC), (3, (0x30 >> 2) << 4 | 1)]
    assert child.view(df).first()["z"] == ((0x30 >> 2) << 4 | 1) + 1
    assert child.is_a(t)
    assert not t.is_a(child)
    assert child.all_fields() == (("b0", "int"), ("z", "int"))
    assert [r[0] for r in df.select(kind.decode(F.col("code"))).collect()] == ["x", "y"]
    for form in ("text", "network", "host"):
        enc, dec = codec("micros_clock", form)
        assert df.select(dec(enc(F.lit(1704067200123456).cast("bigint")))).first()[0] == 1704067200123456
    assert df.select(operator("micros_clock", "diff")(F.lit(5), F.lit(3))).first()[0] == 2


def test_records_with_false_markers():
    one = records.encode_events([(1, 2, 3, 4, 5.0)])
    body = len(one).to_bytes(2, "big") + one
    data = b"noise" + records.MARKER + b"\x00\x01" + records.MARKER + body + b"\xc5\x5c" + records.MARKER + body + records.MARKER
    assert list(records.frames(data, True)) == [one, one]


@pytest.mark.parametrize("how", ["varlen", "framed"])
def test_records_of_variable_size(spark, how):
    rows = [(1000 + i, i, i % 7, "view", float(i)) for i in range(700)]
    cells = spark.createDataFrame(rows, "__t long, __pos long, vci long, vpi string, len double").coalesce(1)
    got = getattr(records, how)(records.encoded(cells, how)).collect()
    assert sorted(map(tuple, got)) == [(1000 + i, i, i % 7, 4, float(i), records.payload(i)) for i in range(700)]
    head = records.encode_events([(1, 2, 3, 4, 5.0)])[: records.HEAD.itemsize]
    mark = records.MARKER if how == "framed" else b""
    bodies = [head + b"x" * n for n in (0, 35, 1, 1500)]
    blob = spark.createDataFrame([(b"".join(mark + len(b).to_bytes(2, "big") + b for b in bodies),)], "content binary")
    assert [r["payload"] for r in getattr(records, how)(blob).collect()] == [b[len(head) :] for b in bodies]


def test_record_shorter_than_its_head_is_an_error():
    with pytest.raises(ValueError, match="shorter"):
        list(records.frames(b"\0\x05abcde", False))


def test_small_streams(spark, stream):
    none = stream.limit(0)
    assert flow(none).tumble(span=5).fold(n=count()).to("x").graph.run()["x"].count() == 0
    assert flow(none).fold(n=count()).to("x").graph.run()["x"].first()["n"] == 0
    single = stream.where("__pos = 0")
    assert flow(single).glide(rows=2).fold(n=count()).to("x").graph.run()["x"].count() == 0
    assert lookback.semi(single, "vci", 5).count() == 0
    assert micros("5 ms") == 5000


def test_relational(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k long, t long")
    right = spark.createDataFrame([(1, 2, "a"), (1, 5, "b"), (2, 10, "c")], "k long, t long, v string")
    assert sorted(map(tuple, relational.as_of(left, right, ["k"], "t", ["v"]).collect()), key=repr) == sorted([(1, 5, "b"), (1, 1, None), (2, 9, None)], key=repr)
    spans = spark.createDataFrame([(0, 3, "x"), (4, 12, "y")], "a long, z long, n string")
    assert sorted((r["t"], r["n"]) for r in relational.range_join(left, spans, "t", "a", "z", 4).collect()) == [(1, "x"), (5, "y"), (9, "y")]


@pytest.fixture
def small_blocks(monkeypatch):
    """Blocks of a few records, so that every edge is crossed."""
    from traceflow.operators import order

    for name, size in (("SUM_BLOCK", 7), ("ROW_BLOCK", 5), ("EDGES", 2)):
        monkeypatch.setattr(order, name, size)


def hot_rows(n=150, seed=4):
    """One key holds nine records of ten."""
    import random

    r = random.Random(seed)
    return [(5 * i + r.randint(0, 4), i, "k" if r.random() < 0.9 else r.choice("ab"), r.choice([None, 1, 2, 3, 50]), r.randint(0, 9)) for i in range(n)]


def substreams(rows, keyed):
    out = {}
    for x in rows:
        out.setdefault(x[2] if keyed else None, []).append(x)
    return out.items()


@pytest.mark.parametrize("keyed", [False, True])
@pytest.mark.parametrize("filtered", [False, True])
def test_positional_operators_against_loops(spark, small_blocks, keyed, filtered):
    rows = hot_rows()
    df = spark.createDataFrame(rows, "__t long, __pos long, key string, v long, w long").repartition(3)
    flow = lambda: Graph().source(df)
    some = [x for x in rows if not filtered or x[4] > 3]

    def ready():
        f = flow().keep("w > 3") if filtered else flow()
        return f.split("key") if keyed else f

    def run(f):
        return sorted(tuple(r) for r in f.to("out").graph.run()["out"].collect())

    head = lambda k: (k,) if keyed else ()
    want = sorted((*head(k), i // 6, len(s[i : i + 6]), sum(x[4] for x in s[i : i + 6])) for k, s in substreams(some, keyed) for i in range(0, len(s), 6))
    got = run(ready().tumble(rows=6).fold(n=count(), s=total("w")))
    assert sorted(tuple(r) for r in got) == sorted((w[0], w[1], *w[2:]) if keyed else w for w in want)
    want = sorted((*head(k), s[i][1], sum(x[4] for x in s[i - 3 : i + 1])) for k, s in substreams(some, keyed) for i in range(3, len(s)))
    for form in ("normal", "moving", "auto"):
        assert run(ready().glide(rows=4, form=form).fold(p=Agg("max", "__pos"), s=total("w"))) == want
    want = sorted((*head(k), x[1], sum(1 for y in s if x[0] - 20 < y[0] <= x[0])) for k, s in substreams(some, keyed) for x in s)
    assert run(ready().glide(span=20).fold(p=Agg("max", "__pos"), n=count())) == want
    wins, want = {}, []
    for k, s in substreams(some, keyed):
        at, n = 0, 0
        for x in s:
            n += 1
            if x[4] == 9:
                want.append((*head(k), at, n))
                at, n = at + 1, 0
        want += [(*head(k), at, n)] if n else []
    assert run(ready().tumble(until="w = 9").fold(n=count())) == sorted(want)
    hit = lambda s, i: s[i][3] is not None and any(y[3] == s[i][3] for y in s[max(0, i - 3) : i])
    for how, sign in (("semi", True), ("anti", False)):
        got = ready().pick("v", "key", p="__pos").lookback("v", 3, how=how).pick("p")
        assert [r[-1] for r in sorted(run(got), key=lambda r: r[-1])] == sorted(s[i][1] for _, s in substreams(some, keyed) for i in range(len(s)) if hit(s, i) == sign)
    want = sorted((s[i][1], y[1]) for _, s in substreams(some, keyed) for i in range(len(s)) for y in s[max(0, i - 3) : i] if s[i][3] is not None and y[3] == s[i][3])
    emit = {"a": "now.p", "b": "then.p"}
    for impl in ("hash", "loop"):
        assert run(ready().pick("v", "key", p="__pos").lookback("v", 3, how="pairs", emit=emit, impl=impl)) == want
    want = sorted((s[i][1], y[1]) for _, s in substreams(some, keyed) for i in range(len(s)) for y in s[max(0, i - 3) : i] if y[4] > 2 * s[i][4])
    assert run(ready().pick("w", "key", p="__pos").lookback(None, 3, how="pairs", emit=emit, where="then.w > 2 * now.w")) == want


def test_as_of_and_other_stream_against_loops(spark, small_blocks):
    from traceflow.operators import lookback, relational

    rows = hot_rows()
    df = spark.createDataFrame(rows, "__t long, __pos long, key string, v long, w long").repartition(3)
    left, right = df.where("w > 5"), df.where("w <= 5").select("key", "__t", F.col("__pos").alias("then"))
    got = {r["__pos"]: r["then"] for r in relational.as_of(left.select("key", "__t", "__pos"), right, ["key"], "__t", ["then"], block=30).collect()}
    for x in rows:
        if x[4] > 5:
            before = [y for y in rows if y[4] <= 5 and y[2] == x[2] and y[0] <= x[0]]
            assert (got[x[1]] is None) == (not before)
            if before:
                assert max(y[0] for y in before) == dict((y[1], y[0]) for y in rows)[got[x[1]]]
    hit = {r["__pos"] for r in lookback.semi_across(left, df.where("w <= 5"), "v", 4, block=9).collect()}
    want = set()
    for x in rows:
        if x[4] > 5 and x[3] is not None:
            last = [y for y in rows if y[4] <= 5 and y[1] < x[1]][-4:]
            want |= {x[1]} if any(y[3] == x[3] for y in last) else set()
    assert hit == want


def test_minimize_is_exact():
    from traceflow.plans.optimize import minimize

    assert minimize(("v > 9007199254740993", "v > 9007199254740992")) == ("v > 9007199254740993",)


def test_moving_form_on_doubles_keeps_nan_out(spark):
    rows = [(i, i, float("nan") if i == 3 else 1.0) for i in range(20)]
    f = Graph().source(spark.createDataFrame(rows, "__t long, __pos long, v double")).glide(rows=2, form="moving").fold(p=Agg("max", "__pos"), s=total("v"))
    got = {r["p"]: r["s"] for r in f.to("out").graph.run()["out"].collect()}
    assert [p for p, s in sorted(got.items()) if s != s] == [3, 4]


def test_batch_is_typed_and_whole(spark):
    rows = [(i, i, "ab"[i % 2], 2**60 + i) for i in range(10)]
    f = Graph().source(spark.createDataFrame(rows, "__t long, __pos long, key string, v long"))
    f.fold(most=Agg("max", "v"), first=Agg("first", "v")).to("all")
    f.keep("v < 0").fold(n=count(), first=Agg("first", "v")).to("none")
    f.split("key").tumble(span=4).fold(least=Agg("min", "v"), text=Agg("max", "key")).to("keys")
    f.glide(rows=2).fold(d=Agg("diff", "v")).to("gaps")
    b, alone = f.graph.batch(), f.graph.run()
    for name in f.graph.results:
        mine = b.where(F.col("result") == name).select(f"{name}.*")
        assert sorted(map(tuple, mine.select(*alone[name].columns).collect())) == sorted(map(tuple, alone[name].collect()))
        assert dict(mine.dtypes) == dict(alone[name].dtypes)


def test_time_range_reaches_the_scan(spark):
    if not os.path.isdir("/root/testdata/sf0.001"):
        pytest.skip("no tables")
    from traceflow import workloads

    plan = workloads.QUERIES["time_range"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    pushed = plan.split("PushedFilters")[1].split("]")[0]
    assert "GreaterThanOrEqual(ts" in pushed and "LessThanOrEqual(ts" in pushed


def test_extensions(spark):
    from traceflow.functions import aggregates

    aggregates.register_function(spark, "twice_of", lambda s: s * 2, "bigint")
    aggregates.register_aggregate("longest_rise", aggregates.stepwise(lambda: F.struct(F.lit(None).cast("long").alias("last"), F.lit(0).alias("run"), F.lit(0).alias("best")), lambda s, v: F.struct(v.alias("last"), F.when(v > s["last"], s["run"] + 1).otherwise(0).alias("run"), F.greatest(s["best"], F.when(v > s["last"], s["run"] + 1).otherwise(0)).alias("best")), lambda s: s["best"]))
    rows = [(i, i, [5, 1, 2, 3, 9, 4, 5][i]) for i in range(7)]
    f = Graph().source(spark.createDataFrame(rows, "__t long, __pos long, v long")).pick("v", d="twice_of(v)")
    f.fold(rise=Agg("longest_rise", "v"), m=Agg("stable_mean", "d")).to("out")
    r = f.graph.run()["out"].first()
    assert r["rise"] == 3 and abs(r["m"] - 2 * 29 / 7) < 1e-12


def test_scales_merge_like_plain_windows(stream):
    widths = {"ten": 10, "forty": 40}
    aggs = {"n": count(), "m": mean("len"), "top": Agg("max", "len")}
    merged = flow(stream).split("kind").scales(widths, **aggs)
    apart = flow(stream).split("kind").scales(widths | {"odd": 15}, **aggs)  # not a multiple of the finest: every record goes to each scale
    a, b = ({tuple(r) for r in f.to("out").graph.run()["out"].select("kind", "scale", "__win", "n", F.round("m", 9), "top").collect() if r["scale"] != "odd"} for f in (merged, apart))
    assert a == b
    for name, w in widths.items():
        plain = flow(stream).split("kind").tumble(w).fold(**aggs).to("out").graph.run()["out"]
        assert {tuple(r) for r in plain.select("kind", F.lit(name), "__win", "n", F.round("m", 9), "top").collect()} == {r for r in a if r[1] == name}


def test_scales_without_values(spark):
    df = spark.createDataFrame([(1, 0, None), (2, 1, None)], "__t long, __pos long, len double")
    assert {(r["scale"], r["m"]) for r in flow(df).scales({"a": 10, "b": 20}, m=mean("len")).to("out").graph.run()["out"].collect()} == {("a", None), ("b", None)}


def test_successive_windows(stream):
    got = flow(stream).split("kind").tumble(7).fold(n=count()).successive().to("out").graph.run()["out"].collect()
    want, before = {}, {}
    for r in sorted(stream.collect(), key=lambda r: r["__t"]):
        want[r["kind"], r["__t"] // 7] = want.get((r["kind"], r["__t"] // 7), 0) + 1
    for k, win in sorted(want):
        before[k, win] = max((w for j, w in want if j == k and w < win), default=None)
    assert {(r["kind"], r["__win"]): (r["n"], r["n_before"]) for r in got} == {k: (n, want.get((k[0], before[k]))) for k, n in want.items()}
    with pytest.raises(GraphError):
        flow(stream).successive()


def test_outliers_of_substreams_with_null_keys(spark):
    rows = [(0, 0, None, 1.0), (1, 1, "a", 5.0), (10, 2, None, 2.0), (11, 3, "a", 4.0), (12, 4, "b", 9.0)]
    df = spark.createDataFrame(rows, "__t long, __pos long, kind string, len double")
    got = flow(df).split("kind").outliers(10, "len > m", m=mean("len")).pick(pos="__pos").to("out").graph.run()["out"].collect()
    assert [r["pos"] for r in got] == [2]


def test_bounded_glide_is_the_bounded_buffer(spark, stream):
    got = flow(stream).split("kind").pick(pos="__pos").glide(span=20, max_rows=3).fold(pos=Agg("last", "pos"), n=count()).to("out").graph.run()["out"].collect()
    held, want = {}, set()
    for r in sorted(stream.collect(), key=lambda r: r["__pos"]):
        h = held[r["kind"]] = [t for t in held.get(r["kind"], []) if t > r["__t"] - 20]
        if len(h) < 3:
            h.append(r["__t"])
            want.add(r["__pos"])
    assert {r["pos"] for r in got} <= want and max(r["n"] for r in got) <= 3
    kept = bounded.moving(stream, 20, 3, ("kind",)).where("kept")
    assert {r["__pos"] for r in kept.collect()} == want
    with pytest.raises(Exception, match="more than 3 records"):
        flow(stream).glide(span=20, max_rows=3, overflow="fail").fold(n=count()).to("out").graph.run()["out"].collect()
    with pytest.raises(GraphError):
        flow(stream).glide(rows=5, max_rows=3)
    odd = spark.createDataFrame([(1, 0, None, "a"), (2, 1, "a", None), (3, 2, "", "a")], "__t long, __pos long, x string, y string")
    assert bounded.moving(odd, 20, 1, ("x", "y")).where("kept").count() == 3


def test_lists_and_other_streams(stream):
    f = flow(stream)
    f.graph.preload("some", stream.select("vci").where("vci < 2"))
    assert run(f.listed("some", "vci")) == run(flow(stream).keep("vci < 2"))
    assert run(f.listed("some", "vci", "left_anti")) == run(flow(stream).keep("vci >= 2"))
    with pytest.raises(GraphError):
        f.listed("none", "vci")
    got = {r["pos"] for r in f.keep("kind = 'a'").recent_in(f.keep("kind = 'b'"), "vci", 3).pick(pos="__pos").to("across").graph.run()["across"].collect()}
    seen, want = [], set()
    for r in sorted(stream.collect(), key=lambda r: r["__pos"]):
        if r["kind"] == "b":
            seen.append(r["vci"])
        elif r["vci"] in seen[-3:]:
            want.add(r["__pos"])
    assert got == want


def test_expand(spark, stream):
    n = flow(stream).keep("vci < 3").expand("transform(sequence(0, vci), i -> struct(i AS i, kind AS kind))").fold(n=count()).to("out").graph.run()["out"].first()["n"]
    assert n == sum(r["vci"] + 1 for r in stream.collect() if r["vci"] < 3)
    with pytest.raises(GraphError):
        flow(stream).expand()


def test_narrow_projection_goes_before_lookback(stream):
    f = flow(stream).lookback("vci", 5).pick("vci", size="length(kind)")
    top, trace = optimize.rewrite(f.node)
    assert "narrow projection before look-back" in trace and top.kind == "lookback"
    assert run(f, True) == run(f, False)
    for names, size in (((), "length(kind)"), (("vci",), "vci / len")):  # without the key; may raise
        assert optimize.rewrite(flow(stream).lookback("vci", 5).pick(*names, size=size).node)[0].kind == "pick"


def test_budget_refuses_before_the_run(stream):
    f = flow(stream)
    f.split("vci").lookback("kind", 10).to("recent")
    f.split("vci").glide(rows=5).fold(n=count()).to("moving")
    got = {(r["operator"], r["detail"]): (r["state_rows"], r["state_bytes"]) for r in capacity.estimate(f.graph).collect()}
    assert got["split", "vci"][0] == 7 and got["lookback", "kind"][0] == 70 and got["glide", "5"][0] == 35
    assert got["glide", "5"][1] == 35 * (8 + 9 + 8 + 16)  # vci, kind of one byte, len, the row
    assert set(f.graph.run(budget=1 << 20)) == {"recent", "moving"}
    with pytest.raises(GraphError, match="lookback kind"):
        f.graph.run(budget=1000)
