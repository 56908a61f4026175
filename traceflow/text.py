"""Queries as text: one `source NAME` line, then lines `from NAME | step | step -> NAME`; -> names a result, => a pipe for later lines."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from traceflow.flow import Flow, Graph, GraphError, interleave
from traceflow.functions.aggregates import Agg

CALL = re.compile(r"(\w+)=(\w+)\(([^)]*)\)")


def _options(text: str) -> dict:
    """name=value pairs; values with blanks stand in double quotes, or in single ones."""
    found = re.findall(r"""(\w+)=("[^"]*"|'[^']*'|\S+)""", text)
    return {k: int(v) if v.isdigit() else v[1:-1] if v[0] in "\"'" else v for k, v in found}


def _aggregates(text: str) -> dict[str, Agg]:
    return {n: Agg(fn, field.strip() or None) for n, fn, field in CALL.findall(text)}


def _step(flow: Flow, text: str, pipes: dict[str, Flow]) -> Flow:
    word, _, rest = text.strip().partition(" ")
    rest = rest.strip()
    if word == "keep":
        return flow.keep(*[p.strip() for p in rest.split(";")])
    if word == "pick":
        plain, computed = [], {}
        for part in rest.split(","):
            name, eq, e = part.partition("=")
            if eq:
                computed[name.strip()] = e.strip()
            else:
                plain.append(name.strip())
        return flow.pick(*plain, **computed)
    if word in ("split", "unsplit"):
        return getattr(flow, word)(*[k.strip() for k in rest.split(",") if k.strip()])
    if word in ("tumble", "glide"):
        return getattr(flow, word)(**_options(rest))
    if word == "fold":
        return flow.fold(**_aggregates(rest))
    if word == "assemble":
        head, _, facts = rest.partition(";")
        return flow.assemble(**_options(head), **_aggregates(facts))
    if word == "lookback":
        head, _, emit = rest.partition(";")
        fields = dict(part.strip().split("=", 1) for part in emit.split(",")) if emit.strip() else None
        return flow.lookback(**({"key": None} | _options(head)), emit=fields)
    if word == "scales":
        head, _, aggs = rest.partition(";")
        return flow.scales(_options(head), **_aggregates(aggs))
    if word == "successive":
        return flow.successive()
    if word == "outliers":
        head, _, stats = rest.rpartition(";")
        return flow.outliers(**_options(head), **_aggregates(stats))
    if word in ("recent", "listed"):
        name, _, options = rest.partition(" ")
        return flow.recent_in(pipes[name], **_options(options)) if word == "recent" else flow.listed(name, **_options(options))
    if word == "expand":
        return flow.expand(rest)
    if word == "mix":
        return interleave(flow, *[pipes[n.strip()] for n in rest.split(",")])
    raise GraphError(f"unknown step: {word}")


def compile_text(text: str, tables: dict[str, DataFrame], lists: dict[str, DataFrame] | None = None) -> Graph:
    graph, pipes = Graph(), {}
    for name, df in (lists or {}).items():
        graph.preload(name, df)
    for line in filter(None, map(str.strip, text.splitlines())):
        if line.startswith("source "):
            name = line.split()[1]
            pipes[name] = graph.source(tables[name], name)
            continue
        m = re.fullmatch(r"from\s+(\w+)\s*(.*?)\s*(->|=>)\s*(\w+)", line)
        if not m:
            raise GraphError(f"cannot read: {line}")
        flow = pipes[m[1]]
        for step in filter(None, map(str.strip, m[2].split("|"))):
            flow = _step(flow, step, pipes)
        pipes[m[4]] = flow.named(m[4])
        if m[3] == "->":
            flow.to(m[4])
    graph.check()
    return graph
