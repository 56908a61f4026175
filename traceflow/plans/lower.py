"""Operator graph to DataFrames. Equal nodes are lowered once; Catalyst does the rest."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from traceflow.functions.aggregates import SPECS, TABLE_FUNCTIONS, value, whole
from traceflow.operators import bounded, lookback, relational
from traceflow.operators.index import raw_range
from traceflow.operators.order import prefix_sum, tie_breakers, with_halo_rows, with_halo_span, with_keyed_rank, with_rank
from traceflow.plans.ir import Node
from traceflow.plans.optimize import COMPARE

CLOCK = ("__t", "__pos")


@dataclass(frozen=True)
class State:
    df: DataFrame
    keys: tuple[str, ...] = ()
    window: Node | None = None
    ok: bool = False  # a column __ok says which records of a kept window qualify
    clocks: frozenset[str] = frozenset({"__t"})  # fields that are the time of the record
    gaps: bool = False  # positions may have gaps or repeat: a filter, fold or interleave stands below


def ranked(s: State) -> tuple[DataFrame, str]:
    """The stream with a column that counts its records from 0, for each substream where it is split: the position, or a rank where positions have gaps."""
    if s.keys:
        return with_keyed_rank(s.df, s.keys), "__rank"
    return (with_rank(s.df), "__rank") if s.gaps else (s.df, "__pos")


def lower(tops: dict[str, Node], sources: dict[str, tuple[DataFrame, str]]) -> dict[str, DataFrame]:
    memo: dict[Node, State] = {}
    return {k: visible(state(n, sources, memo).df) for k, n in tops.items()}


def visible(df: DataFrame) -> DataFrame:
    return df.drop(*[c for c in df.columns if c.startswith("__") and c != "__win"])


def state(n: Node, sources: dict, memo: dict[Node, State]) -> State:
    if n not in memo:
        kids = [state(k, sources, memo) for k in n.kids]
        if n.kind == "source":
            df, _, *dense = sources[n.arg("name")]
            memo[n] = State(df, gaps=dense == [False], clocks=frozenset({"__t", "ts"} if {"__raw", "ts"} <= set(df.columns) else {"__t"}))
        elif n.kind == "listed":
            memo[n] = replace(kids[0], df=lookback.from_list(kids[0].df, sources["list", n.arg("name")], n.arg("on"), n.arg("how")), gaps=True)
        elif n.kind == "interleave":
            memo[n] = _interleave(n, kids, memo)
        else:
            memo[n] = LOWERINGS[n.kind](n, *kids)
    return memo[n]


def _keep(n: Node, s: State) -> State:
    passed = " AND ".join(f"({p})" for p in n.arg("predicates"))
    if s.window is not None and s.window.kind == "tumble" and s.window.arg("empty") == "keep":
        ok = F.coalesce(F.expr(passed), F.lit(False))
        return replace(s, df=s.df.withColumn("__ok", F.col("__ok") & ok if s.ok else ok), ok=True)
    df = s.df.where(passed)
    for p in n.arg("predicates"):  # ranges of the clock once more, as a condition on the raw time, which reaches the file scan
        m = COMPARE.match(p)
        if m and m[1] in s.clocks and m[3].lstrip("-").isdigit():
            t = int(m[3])
            df = df.where(raw_range(s.df, t if m[2] in (">", ">=", "=") else None, t if m[2] in ("<", "<=", "=") else None))
    return replace(s, df=df, gaps=True)


def _pick(n: Node, s: State) -> State:
    names = {name for name, _ in n.arg("outputs")}
    kept = [c for c in s.df.columns if (c.startswith("__") or c in s.keys) and c not in names]
    clocks = frozenset({"__t"} | {name for name, e in n.arg("outputs") if e in s.clocks})
    return replace(s, df=s.df.select(*kept, *[F.expr(e).alias(name) for name, e in n.arg("outputs")]), clocks=clocks)


def _child(n: Node, s: State) -> State:
    df = s.df.where(n.arg("when")) if n.arg("when") else s.df
    for name, e in n.arg("computed"):
        df = df.withColumn(name, F.expr(e))
    return replace(s, df=df, gaps=s.gaps or bool(n.arg("when")))


def _split(n: Node, s: State) -> State:
    return replace(s, keys=(*s.keys, *(k for k in n.arg("keys") if k not in s.keys)))


def _unsplit(n: Node, s: State) -> State:
    return replace(s, keys=tuple(k for k in s.keys if k not in n.arg("keys")))


def _interleave(n: Node, branches: list[State], memo: dict[Node, State]) -> State:
    """Branches that only filter and project one input become one scan: each record yields a struct for every branch it passes."""
    single = _one_scan(n, branches, memo)
    if single is not None:
        return single
    df = branches[0].df
    for b in branches[1:]:
        df = df.unionByName(b.df)
    return replace(branches[0], df=df, gaps=True)


def _one_scan(n: Node, branches: list[State], memo: dict[Node, State]) -> State | None:
    paths = []
    for k in n.kids:
        predicates, outputs = [], None
        while k.kind in ("keep", "pick"):
            if k.kind == "pick":
                if outputs is not None:
                    return None
                outputs = k.arg("outputs")
            elif outputs is None and k.kind == "keep":
                return None  # a filter on computed fields
            else:
                predicates += k.arg("predicates")
            k = k.kids[0]
        if outputs is None:
            return None
        paths.append((k, predicates, outputs))
    if len({p[0] for p in paths}) != 1 or branches[0].window is not None:
        return None
    types = dict(branches[0].df.dtypes)
    if any(dict(b.df.dtypes) != types for b in branches[1:]):
        return None
    base = memo.get(paths[0][0])
    if base is None:
        return None
    rows = [F.when(F.expr(" AND ".join(f"({p})" for p in ps) or "TRUE"), F.struct(*[F.col(c) for c in CLOCK], *[F.expr(e).cast(types[name]).alias(name) for name, e in out])) for _, ps, out in paths]
    some = " OR ".join("(" + (" AND ".join(f"({p})" for p in ps) or "TRUE") + ")" for _, ps, _ in paths)
    df = base.df.where(some).select(F.explode(F.filter(F.array(*rows), lambda x: x.isNotNull())).alias("r")).select("r.*")
    return replace(branches[0], df=df, gaps=True)


def _tumble(n: Node, s: State) -> State:
    if n.arg("span") is not None:
        win = F.floor((F.col("__t") - n.arg("anchor")) / n.arg("span"))
        return replace(s, df=s.df.withColumn("__win", win), window=n, ok=False)
    if n.arg("rows") is not None:
        df, pos = ranked(s)
        return replace(s, df=df.withColumn("__win", F.floor(F.col(pos) / n.arg("rows"))).drop("__rank"), window=n, ok=False)
    closes = F.coalesce(F.expr(n.arg("until")), F.lit(False)).cast("long")
    df = prefix_sum(s.df.withColumn("__close", closes), F.col("__close"), "__sum", tie=tie_breakers(s.df) if s.gaps else None, keys=s.keys)
    return replace(s, df=df.withColumn("__win", F.col("__sum") - F.col("__close")).drop("__sum"), window=n, ok=False)


def _glide(n: Node, s: State) -> State:
    most = n.arg("max_rows")
    if most is None:
        return replace(s, window=n)
    df = bounded.moving(s.df, n.arg("span"), most, s.keys)
    kept = F.col("kept") if n.arg("overflow") == "drop" else F.when(F.col("kept"), True).otherwise(F.raise_error(F.lit(f"a window holds more than {most} records")).cast("boolean"))
    return replace(s, df=df.where(kept).drop("kept"), window=n, gaps=True)


def _clock(df: DataFrame) -> list[Column]:
    return [F.max(c).alias(c) for c in CLOCK if c in df.columns]


def _fold(n: Node, s: State) -> State:
    aggs = n.arg("aggs")
    if s.window is not None and s.window.kind == "glide":
        return replace(s, df=_moving(s, aggs), window=None, gaps=True)
    ok = F.col("__ok") if s.ok else None
    by = [*s.keys, *(["__win"] if s.window is not None else [])]
    out = [whole(a, ok).alias(name) for name, a in aggs]
    df = s.df.groupBy(*by).agg(*out, *_clock(s.df)) if by else s.df.agg(*out, *_clock(s.df))
    return State(df, s.keys, gaps=True)


def exact(df: DataFrame, v: Column) -> bool:
    """Whether differences of running totals of v are exact: integers and decimals; with floating point one NaN or infinity would stay in all later windows of the block, and
    large totals would swallow small values. Other types take the normal form."""
    kind = df.select(v.alias("v")).dtypes[0][1]
    return kind in ("tinyint", "smallint", "int", "bigint") or kind.startswith("decimal")


def _moving(s: State, aggs: tuple) -> DataFrame:
    n = s.window
    rows, span = n.arg("rows"), n.arg("span")
    if n.arg("since") is not None:
        starts = F.coalesce(F.expr(n.arg("since")), F.lit(False)).cast("long")
        df = prefix_sum(s.df, starts, "__seg", tie=tie_breakers(s.df) if s.gaps else None, keys=s.keys)
        w = Window.partitionBy(*s.keys, "__seg").orderBy(*CLOCK).rowsBetween(Window.unboundedPreceding, 0)
        return df.select(*s.keys, *CLOCK, *[(value(a) if a.fn == "own" else whole(a).over(w)).alias(name) for name, a in aggs])
    clock, part = CLOCK, [*s.keys, "__block"]
    if rows is not None:
        df, pos = ranked(s)
        df, clock = with_halo_rows(df, rows, pos=pos), (pos,) if pos == "__rank" else CLOCK
    else:
        df = with_halo_span(s.df, span)
    ordered = Window.partitionBy(*part).orderBy(*clock)
    frame = ordered.rowsBetween(-(rows - 1), 0) if rows is not None else Window.partitionBy(*part).orderBy("__t").rangeBetween(-(span - 1), 0)
    running = ordered.rowsBetween(Window.unboundedPreceding, 0) if rows is not None else Window.partitionBy(*part).orderBy("__t").rangeBetween(Window.unboundedPreceding, 0)
    out = []
    for name, a in aggs:
        v, spec = value(a), SPECS[a.fn]
        if a.fn == "own":
            c = v
        elif a.fn == "diff" and rows is not None:
            c = v - F.lag(v, rows - 1).over(ordered)
        elif n.arg("form") in ("moving", "auto") and spec.invertible and rows is not None and exact(df, v):
            parts, finish = spec.invertible
            c = finish(*[F.sum(p(v)).over(running) - F.coalesce(F.sum(p(v)).over(ordered.rowsBetween(Window.unboundedPreceding, -rows)), F.lit(0)) for p in parts])
        else:
            c = spec.whole(v).over(frame)
        out.append(c.alias(name))
    full = F.count(F.lit(1)).over(ordered.rowsBetween(-(rows - 1), 0)).alias("__full") if rows is not None else F.lit(None).alias("__full")
    df = df.select(*s.keys, *CLOCK, "__home", full, *out).where("__home")
    if rows is not None and n.arg("warmup") == "skip":
        df = df.where(F.col("__full") == rows)
    return df.drop("__full", "__home")


def _assemble(n: Node, s: State) -> State:
    by = [*s.keys, "__win"]
    part = F.expr(n.arg("part"))
    inner = F.transform(F.array_sort(F.collect_list(F.struct(*CLOCK, part.alias("p")))), lambda x: x["p"])
    binary = dict(s.df.select(part.alias("p")).dtypes)["p"] == "binary"
    packet = F.encode(F.array_join(F.transform(inner, lambda p: F.decode(p, "ISO-8859-1")), ""), "ISO-8859-1") if binary else F.array_join(inner, n.arg("sep"))
    facts = [whole(a).alias(name) for name, a in n.arg("facts")]
    closed = F.max("__close") if "__close" in s.df.columns else F.lit(1)
    df = s.df.groupBy(*by).agg(packet.alias("packet"), F.count("*").alias("n_parts"), (closed == 1).alias("complete"), *facts, *_clock(s.df))
    if n.arg("incomplete") == "drop":
        df = df.where("complete")
    return State(df.drop("__win"), s.keys, gaps=True)


def _lookback(n: Node, s: State) -> State:
    key, rows, how, emit = n.arg("key"), n.arg("rows"), n.arg("how"), dict(n.arg("emit"))
    df, pos = ranked(s)
    if how in ("semi", "anti"):
        return replace(s, df=getattr(lookback, how)(df, key, rows, pos, s.keys).drop("__rank"), gaps=True)
    test = n.arg("where")
    impl = "loop" if test else n.arg("impl") if n.arg("impl") != "auto" else lookback.choose(rows, True)
    if impl == "hash":
        return replace(s, df=lookback.pairs_hash(df, key, rows, emit, pos=pos, keys=s.keys), gaps=True)
    return replace(s, df=lookback.pairs_loop(df, test or f"now.{key} = then.{key}", rows, emit, pos=pos, keys=s.keys), gaps=True)


#: Aggregates of a coarse window that follow from the same aggregates of the fine ones inside it.
ROLL = {"count": F.sum, "sum": F.sum, "min": F.min, "max": F.max}


def _scales(n: Node, s: State) -> State:
    """Where every width is a multiple of the finest and the aggregates can be merged, records are folded once, at the finest; otherwise each record goes to a window of every scale."""
    spans, aggs = n.arg("spans"), n.arg("aggs")
    finest = spans[0][1]
    at = F.floor(F.col("__t") / finest)
    scale = F.explode(F.array(*[F.struct(F.lit(name).alias("scale"), F.lit(w).cast("bigint").alias("w")) for name, w in spans]))
    by = [*s.keys, "scale", "__win"]
    if all(w % finest == 0 for _, w in spans) and all(a.fn in (*ROLL, "mean") for _, a in aggs):
        parts = [x for name, a in aggs for x in ([F.sum(value(a)).alias(f"{name}__s"), F.count(value(a)).alias(f"{name}__n")] if a.fn == "mean" else [whole(a).alias(name)])]
        fine = s.df.groupBy(*s.keys, at.alias("__fine")).agg(*parts, *_clock(s.df)).withColumn("__scale", scale)
        merged = [(F.try_divide(F.sum(f"{name}__s"), F.sum(f"{name}__n")) if a.fn == "mean" else ROLL[a.fn](name)).alias(name) for name, a in aggs]
        spread = fine.withColumn("scale", F.col("__scale.scale")).withColumn("__win", F.floor(F.col("__fine") / (F.col("__scale.w") / F.lit(finest))))
        return State(spread.groupBy(*by).agg(*merged, *_clock(s.df)), s.keys, gaps=True)
    spread = s.df.withColumn("__scale", scale).withColumn("scale", F.col("__scale.scale")).withColumn("__win", F.floor(F.col("__t") / F.col("__scale.w")))
    return State(spread.groupBy(*by).agg(*[whole(a).alias(name) for name, a in aggs], *_clock(s.df)), s.keys, gaps=True)


def _successive(n: Node, s: State) -> State:
    return replace(s, df=relational.last_before(s.df, "__win", keys=s.keys, along=CLOCK))


def _outliers(n: Node, s: State) -> State:
    stats = {name: whole(a) for name, a in n.arg("stats")}
    return replace(s, df=lookback.previous_window(s.df, n.arg("span"), stats, n.arg("predicate"), s.keys), gaps=True)


def _recent(n: Node, probe: State, window: State) -> State:
    return replace(probe, df=lookback.semi_across(probe.df, window.df, n.arg("key"), n.arg("rows")), gaps=True)


def _expand(n: Node, s: State) -> State:
    hidden = [c for c in s.df.columns if c.startswith("__") or c in s.keys]
    if n.arg("records") is not None:
        df = s.df.select(*hidden, F.inline(F.expr(n.arg("records"))))
    else:
        inner = s.df.select(*hidden, *[F.expr(a).alias(f"__a{i}") for i, a in enumerate(n.arg("args"))])
        made = TABLE_FUNCTIONS[n.arg("function")](*[F.col(f"__a{i}").outer() for i in range(len(n.arg("args")))])
        df = inner.lateralJoin(made).drop(*[f"__a{i}" for i in range(len(n.arg("args")))])
    return replace(s, df=df, gaps=True, clocks=frozenset({"__t"}))


LOWERINGS = {"scales": _scales, "successive": _successive, "outliers": _outliers, "recent": _recent, "expand": _expand, "keep": _keep, "pick": _pick, "child": _child, "split": _split, "unsplit": _unsplit, "tumble": _tumble, "glide": _glide, "fold": _fold, "assemble": _assemble, "lookback": _lookback}
