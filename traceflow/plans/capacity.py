"""What a query would need before it runs: state rows and bytes of each operator, ranked, against a budget."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from traceflow.flow import Graph, GraphError
from traceflow.functions.aggregates import SPECS
from traceflow.operators.index import most_in_span
from traceflow.plans.ir import walk
from traceflow.plans.optimize import keys_at

#: Bytes of a field of fixed size; a row of state has some bytes of its own beside its fields.
WIDTHS = {"boolean": 1, "tinyint": 1, "smallint": 2, "int": 4, "float": 4, "date": 4}
ROW = 16


def widths(df: DataFrame) -> dict[str, int]:
    """Bytes of each field: by its type, for texts and bytes the mean over the given records."""
    kinds = dict(df.dtypes)
    long = [c for c, t in kinds.items() if t in ("string", "binary")]
    means = df.agg(*[F.ceil(F.avg(F.octet_length(c))).alias(c) for c in long]).first().asDict() if long else {}
    return {c: (means[c] or 0) + 8 if c in means else WIDTHS.get(t, 8) for c, t in kinds.items()}


def estimate(graph: Graph, budget_bytes: int = 1 << 30, fraction: float = 1.0) -> DataFrame:
    """operator, detail, state_rows, state_bytes, verdict. Splits: distinct keys times the state of what follows; windows: their rows, times the substreams where they count rows of each;
    counted on a sample of the source, all splits and the widths of texts in one pass each. Fields that are computed on the way count as eight bytes."""
    ((df, sort, _),) = graph.sources.values()
    sample = df if fraction >= 1 else df.sample(fraction, seed=7)
    width = widths(sample)
    record = sum(w for c, w in width.items() if not c.startswith("__")) + ROW
    seen: set = set()
    nodes = [n for flow in graph.results.values() for n in walk(flow.node, seen)]
    splits = list(dict.fromkeys(k for n in nodes if n.kind != "source" and (k := keys_at(n)) and set(k) <= set(df.columns)))
    found = sample.agg(*[F.approx_count_distinct(F.struct(*k), 0.02).alias(f"m{i}") for i, k in enumerate(splits)]).first() if splits else ()
    streams = dict(zip(splits, found, strict=True))
    rows = []
    for n in nodes:
        keys = keys_at(n) if n.kind != "source" else ()
        many = streams.get(keys, 1)
        if n.kind == "split":
            rows.append(("split", ",".join(keys), many, many * (sum(width.get(k, 8) for k in keys) + ROW), "misuse" if sort in keys else None))
        elif n.kind == "glide":
            m = n.arg("max_rows") or n.arg("rows")
            m = m * many if m else (most_in_span(sample, n.arg("span")).first()["most"] or 0 if n.arg("span") else 0)
            rows.append(("glide", str(n.arg("rows") or n.arg("span")), m, m * record, None))
        elif n.kind == "lookback":
            m = n.arg("rows") * many
            rows.append(("lookback", n.arg("key") or n.arg("where"), m, m * (record + (ROW if n.arg("key") else 0)), None))
        elif n.kind == "fold":
            rows.append(("fold", ",".join(name for name, _ in n.arg("aggs")), many, many * (sum(SPECS[a.fn].buffer_bytes for _, a in n.arg("aggs")) + ROW), None))
    verdict = lambda size, fixed: fixed or ("over" if size > budget_bytes else "warn" if size > budget_bytes / 2 else "ok")
    out = [(o, d, int(r), int(b), verdict(b, v)) for o, d, r, b, v in rows]
    return df.sparkSession.createDataFrame(out, "operator string, detail string, state_rows long, state_bytes long, verdict string")


def refuse(graph: Graph, budget_bytes: int, fraction: float = 1.0) -> None:
    """Ends with an error that names the operators whose state would go over the budget, and splits on the sort field."""
    bad = estimate(graph, budget_bytes, fraction).where("verdict IN ('over', 'misuse')").collect()
    if bad:
        raise GraphError("; ".join(f"{r['operator']} {r['detail']}: {r['state_bytes']} bytes ({r['verdict']})" for r in bad))


def rank(graph: Graph) -> list[tuple[str, int]]:
    """Results by what dropping each would save: operators that no other result uses."""
    own = {k: set(walk(v.node)) for k, v in graph.results.items()}
    saved = {k: len(s - set().union(*[o for j, o in own.items() if j != k])) for k, s in own.items()}
    return sorted(saved.items(), key=lambda x: -x[1])
