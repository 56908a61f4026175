"""One pass for a batch of queries: results that fold a common input become one scan and one aggregate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from traceflow.functions.aggregates import whole
from traceflow.plans.ir import Node
from traceflow.plans.lower import state, visible


def _branch(top: Node) -> tuple[Node, list[str], tuple[str, ...], Node | None, tuple] | None:
    """(input, predicates, keys, window, aggregates) of a result that is fold(tumble? split* keep* input)."""
    if top.kind != "fold":
        return None
    n, predicates, keys, window, joined = top.kids[0], [], (), None, set()
    while n.kind in ("keep", "split", "unsplit", "tumble"):
        if n.kind == "keep":
            predicates += n.arg("predicates")
        elif n.kind == "split":
            keys = (*(k for k in n.arg("keys") if k not in joined), *keys)
        elif n.kind == "unsplit":
            joined |= set(n.arg("keys"))
        elif window is not None or n.arg("span") is None or n.arg("empty") == "keep":
            return None
        else:
            window = n
        n = n.kids[0]
    return n, predicates, tuple(dict.fromkeys(keys)), window, top.arg("aggs")


def fuse(tops: dict[str, Node], sources: dict) -> DataFrame:
    """result, and for each result a struct column of its own typed fields (null in the rows of others). Results that fold one common input share one scan and one aggregate: each record is
    exploded to the branches whose predicates it passes, grouped by (result, keys, window). A fold without keys or windows gives its row even where no record passes. Results of
    other kinds are computed from the same source and put beside."""
    memo: dict = {}
    branches = {k: _branch(n) for k, n in tops.items()}
    inputs = [b[0] for b in branches.values() if b is not None]
    common = max(inputs, key=inputs.count) if inputs else None
    fused = {k: b for k, b in branches.items() if b is not None and b[0] == common}
    out = _folded(fused, sources, memo) if fused else None
    for name, top in tops.items():
        if name not in fused:
            df = visible(state(top, sources, memo).df)
            rows = df.select(F.lit(name).alias("result"), F.struct(*df.columns).alias(name))
            out = rows if out is None else out.unionByName(rows, allowMissingColumns=True)
    return out.select("result", *tops)


def _folded(branches: dict[str, tuple], sources: dict, memo: dict) -> DataFrame:
    base = state(next(iter(branches.values()))[0], sources, memo).df
    types = dict(base.dtypes)
    aggs = list(dict.fromkeys(a for b in branches.values() for _, a in b[4]))
    keys = list(dict.fromkeys(k for b in branches.values() for k in b[2]))
    kind = "struct<result:string,win:bigint" + "".join(f",k{i}:{types[k]}" for i, k in enumerate(keys)) + ">"
    rows, bare = [], []
    for name, (_, predicates, own, window, _) in branches.items():
        win = F.floor((F.col("__t") - window.arg("anchor")) / window.arg("span")) if window is not None else F.lit(None)
        one = F.struct(F.lit(name).alias("result"), win.cast("bigint").alias("win"), *[(F.col(k) if k in own else F.lit(None)).cast(types[k]).alias(f"k{i}") for i, k in enumerate(keys)]).cast(kind)
        rows.append(F.when(F.expr(" AND ".join(f"({p})" for p in predicates)), one) if predicates else one)
        if not own and window is None:
            bare.append(name)
    spread = base.withColumn("__b", F.explode(F.filter(F.array(*rows), lambda x: x.isNotNull()))).withColumn("__real", F.lit(True))
    if bare:  # one unreal record for each result that must have its row
        none = base.sparkSession.range(1).select(F.explode(F.array(*[F.struct(F.lit(n).alias("result"), F.lit(None).alias("win"), *[F.lit(None).alias(f"k{i}") for i in range(len(keys))]).cast(kind) for n in bare])).alias("__b"), F.lit(False).alias("__real"))
        spread = spread.unionByName(none, allowMissingColumns=True)
    by = [F.col(f"__b.{c}") for c in ("result", "win", *[f"k{i}" for i in range(len(keys))])]
    folded = spread.groupBy(*by).agg(*[whole(a, F.col("__real")).alias(f"m{i}") for i, a in enumerate(aggs)])
    cols = []
    for name, (_, _, own, window, named) in branches.items():
        fields = [F.col(f"k{keys.index(k)}").alias(k) for k in own]
        fields += [F.col("win").alias("__win")] if window is not None else []
        cols.append(F.when(F.col("result") == name, F.struct(*fields, *[F.col(f"m{aggs.index(a)}").alias(n) for n, a in named])).alias(name))
    return folded.select("result", *cols)


def as_maps(tops: dict[str, Node], sources: dict) -> DataFrame:
    """Rows (result, key: JSON of names and texts, win, measures: map of names to doubles) of folds over one common input, for results whose fields differ. Exact values are in fuse()."""
    branches = {k: _branch(n) for k, n in tops.items()}
    if any(b is None for b in branches.values()) or len({b[0] for b in branches.values()}) != 1:
        raise ValueError("only folds over one common input have keys, windows and measures")
    key, win, measures = F.lit(None), F.lit(None), F.lit(None)
    for name, (_, _, keys, window, aggs) in branches.items():
        here = F.col("result") == name
        texts = F.create_map(*[x for k in keys for x in (F.lit(k), F.col(f"{name}.{k}").cast("string"))]) if keys else F.create_map().cast("map<string,string>")
        key = F.when(here, F.to_json(texts)).otherwise(key)
        if window is not None:
            win = F.when(here, F.col(f"{name}.__win")).otherwise(win)
        measures = F.when(here, F.create_map(*[x for n, _ in aggs for x in (F.lit(n), F.col(f"{name}.{n}").try_cast("double"))])).otherwise(measures)
    return fuse(tops, sources).select("result", key.alias("key"), win.cast("bigint").alias("win"), measures.alias("measures"))
