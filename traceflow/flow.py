"""Queries as graphs over one time-sorted source: Graph, Flow and their operators.

Filters, projections and aggregates are given as SQL expressions over the record's fields, so that operators compare by content. A flow may be split by keys (each key value
is then a stream of its own), joined back, cut into windows, and folded. Hidden columns __t (time, microseconds) and __pos (position) travel along.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame

from traceflow.functions.aggregates import Agg
from traceflow.plans.ir import Node, node, walk

UNITS = {"us": 1, "ms": 1_000, "s": 1_000_000, "min": 60_000_000, "h": 3_600_000_000, "d": 86_400_000_000}


class GraphError(ValueError):
    """A query that has no meaning, or one that would need unbounded memory."""


def micros(span: str | int) -> int:
    if isinstance(span, int):
        return span
    n, unit = re.fullmatch(r"\s*([\d.]+)\s*(\w+)\s*", span).groups()
    return int(round(float(n) * UNITS[unit]))


@dataclass(frozen=True)
class Flow:
    graph: Graph
    node: Node
    keys: tuple[str, ...] = ()
    window: str | None = None
    fields: tuple[str, ...] | None = None  # None: those of the source

    def _next(self, n: Node, **changes) -> Flow:
        return Flow(**({"graph": self.graph, "node": n, "keys": self.keys, "window": self.window, "fields": self.fields} | changes))

    def keep(self, *predicates: str) -> Flow:
        """Records that pass all predicates; inside one, AND, OR and NOT are free."""
        return self._next(node("keep", self.node, predicates=tuple(predicates)))

    def pick(self, *names: str, **computed: str) -> Flow:
        outputs = (*((n, n) for n in names), *computed.items())
        return self._next(node("pick", self.node, outputs=outputs), fields=tuple(n for n, _ in outputs))

    def named(self, name: str) -> Flow:
        self.graph.pipes[name] = self
        return self

    def split(self, *keys: str) -> Flow:
        if self.graph.sort in keys:
            self.graph.warnings.append(f"split on the sort field {self.graph.sort}: every record may become a stream; use a window")
        return self._next(node("split", self.node, keys=keys), keys=(*self.keys, *(k for k in keys if k not in self.keys)))

    def unsplit(self, *keys: str) -> Flow:
        if missing := set(keys) - set(self.keys):
            raise GraphError(f"not split by {sorted(missing)}")
        gone = keys or self.keys
        return self._next(node("unsplit", self.node, keys=gone), keys=tuple(k for k in self.keys if k not in gone))

    def fold(self, **aggs: Agg) -> Flow:
        """One record of aggregates for each window, or for each substream, or for the stream."""
        return self._next(node("fold", self.node, aggs=tuple(aggs.items())), window=None, fields=(*self.keys, *aggs))

    def tumble(self, span: str | int | None = None, rows: int | None = None, until: str | None = None, anchor: int = 0, empty: str = "drop") -> Flow:
        """Windows that do not overlap: by time, by count, or each ended by a record for which `until` holds. empty='keep': filters after the window leave its
        windows in place."""
        if sum(x is not None for x in (span, rows, until)) != 1:
            raise GraphError("a window needs exactly one of span, rows, until")
        return self._next(node("tumble", self.node, span=None if span is None else micros(span), rows=rows, until=until, anchor=anchor, empty=empty), window="fixed")

    def glide(self, span: str | int | None = None, rows: int | None = None, since: str | None = None, warmup: str = "skip", form: str = "auto", max_rows: int | None = None, overflow: str = "drop") -> Flow:
        """A window for each record: the last `rows`, those of the last span, or those since the latest record for which `since` holds.
        form: normal (every record again), moving (enter and leave), auto. max_rows: the buffer of a span holds no more; a record that meets a full one is dropped, or with
        overflow='fail' ends the run."""
        if sum(x is not None for x in (span, rows, since)) != 1:
            raise GraphError("a window needs exactly one of span, rows, since")
        if max_rows is not None and (span is None or max_rows < 1 or overflow not in ("drop", "fail")):
            raise GraphError("a bounded buffer needs a span, at least one record, and overflow drop or fail")
        spec = {"span": None if span is None else micros(span), "rows": rows, "since": since, "warmup": warmup, "form": form, "max_rows": max_rows, "overflow": overflow}
        return self._next(node("glide", self.node, **spec), window="moving")

    def assemble(self, part: str, sep: str = "", incomplete: str = "emit", **facts: Agg) -> Flow:
        """The window's parts, in order, as one record with the time and position of its last fragment."""
        if self.window != "fixed":
            raise GraphError("assembly needs a fixed window")
        return self._next(node("assemble", self.node, part=part, sep=sep, incomplete=incomplete, facts=tuple(facts.items())), window=None, fields=(*self.keys, "packet", "n_parts", "complete", *facts))

    def lookback(self, key: str | None, rows: int, how: str = "semi", emit: dict[str, str] | None = None, impl: str = "auto", where: str | None = None) -> Flow:
        """The record against the last `rows` records of the same stream (of the same substream, where it is split), by equality of one field: semi, anti, or pairs with the emitted
        fields (now.x, then.y). Pairs may instead be kept by any condition `where` over now and then."""
        if (key is None) == (where is None) or (where is not None and how != "pairs"):
            raise GraphError("a look-back needs a key, or pairs and a condition")
        return self._next(node("lookback", self.node, key=key, rows=rows, how=how, emit=tuple((emit or {}).items()), impl=impl, where=where), fields=tuple(emit) if emit else self.fields)

    def scales(self, widths: dict[str, str | int], **aggs: Agg) -> Flow:
        """The same aggregates over fixed windows of several widths: one record for each scale and window that has records."""
        spans = tuple(sorted(((name, micros(w)) for name, w in widths.items()), key=lambda x: x[1]))
        return self._next(node("scales", self.node, spans=spans, aggs=tuple(aggs.items())), window=None, fields=(*self.keys, "scale", *aggs))

    def successive(self) -> Flow:
        """After a fold of fixed windows: beside each value that of the window before it (of the same substream) that has one, as <name>_before."""
        if self.node.kind != "fold" or self.node.kids[0].kind != "tumble":
            raise GraphError("successive windows come from a fold of fixed windows")
        values = tuple(f for f in self.fields if f not in self.keys)
        return self._next(node("successive", self.node), fields=(*self.fields, *(f"{v}_before" for v in values)))

    def outliers(self, span: str | int, predicate: str, **statistics: Agg) -> Flow:
        """Records compared with statistics of the fixed window before theirs (of the same substream); the statistics become fields."""
        fields = None if self.fields is None else (*self.fields, *statistics)
        return self._next(node("outliers", self.node, span=micros(span), predicate=predicate, stats=tuple(statistics.items())), fields=fields)

    def recent_in(self, other: Flow, key: str, rows: int) -> Flow:
        """Records whose key is among the last `rows` records of another stream of this graph, on the clock of the common source."""
        if other.graph is not self.graph:
            raise GraphError("streams of different sources cannot be combined")
        if self.keys or other.keys or self.window or other.window:
            raise GraphError("look-back across streams is for streams that are neither split nor cut into windows")
        return self._next(node("recent", self.node, other.node, key=key, rows=rows))

    def listed(self, name: str, on: str, how: str = "left_semi") -> Flow:
        """Records whose field is in a list the graph has preloaded (how='left_anti': is not)."""
        if name not in self.graph.lists or how not in ("left_semi", "left_anti"):
            raise GraphError(f"no list {name}, or a join that is not left_semi or left_anti")
        return self._next(node("listed", self.node, name=name, on=on, how=how))

    def expand(self, records: str | None = None, function: str | None = None, args: tuple[str, ...] = ()) -> Flow:
        """Each record becomes the records that an expression (an array of structs) or a registered table function of the given expressions makes of it, none included."""
        if (records is None) == (function is None):
            raise GraphError("expand needs an expression or a function")
        return self._next(node("expand", self.node, records=records, function=function, args=tuple(args)), fields=None)

    def as_child(self, record_type) -> Flow:
        """Records of the child type, with its fields."""
        computed = tuple(record_type.computed)
        return self._next(node("child", self.node, when=record_type.when, computed=computed), fields=None)

    def recognize(self, children: dict[str, str]) -> dict[str, Flow]:
        """One flow for each protocol, the first whose predicate holds deciding."""
        case = "CASE " + " ".join(f"WHEN {p} THEN '{n}'" for n, p in children.items()) + " END"
        return {n: self.keep(f"({case}) = '{n}'") for n in children}

    def to(self, name: str) -> Flow:
        self.graph.results[name] = self
        return self


class Graph:
    """One source, any number of named results."""

    def __init__(self):
        self.sources: dict[str, tuple[DataFrame, str, bool]] = {}
        self.lists: dict[str, DataFrame] = {}
        self.results: dict[str, Flow] = {}
        self.pipes: dict[str, Flow] = {}
        self.warnings: list[str] = []
        self.sort = "__t"

    def source(self, df: DataFrame, name: str = "source", sort: str = "__t", dense: bool = True) -> Flow:
        """dense: __pos counts the records from 0 without gaps; otherwise it only orders them, and operators that count records rank them first."""
        if self.sources:
            raise GraphError("a query has exactly one source")
        self.sources[name] = (df, sort, dense)
        self.sort = sort
        return Flow(self, node("source", name=name))

    def preload(self, name: str, df: DataFrame) -> Graph:
        """A static list, say from a file, for `listed`."""
        self.lists[name] = df
        return self

    def inputs(self) -> dict:
        """What lowering reads: the source, and the lists under a name no source has."""
        return self.sources | {("list", name): df for name, df in self.lists.items()}

    def use(self, name: str) -> Flow:
        return self.pipes[name]

    def without(self, *names: str) -> Graph:
        """The same query less some results; what only they needed goes too."""
        g = Graph()
        g.sources, g.lists, g.sort, g.pipes = self.sources, self.lists, self.sort, self.pipes
        g.results = {k: v for k, v in self.results.items() if k not in names}
        return g

    def retarget(self, df: DataFrame) -> Graph:
        """The same query over another source that has the fields it uses."""
        g = self.without()
        (name, (_, sort, dense)), *_ = self.sources.items()
        missing = {c for c in next(iter(self.sources.values()))[0].columns if c in self._named()} - set(df.columns)
        if missing:
            raise GraphError(f"the new source lacks {sorted(missing)}")
        g.sources = {name: (df, sort, dense)}
        return g

    def _named(self) -> set[str]:
        """Words that the operators' expressions use."""
        seen: set[Node] = set()
        return {w for v in self.results.values() for n in walk(v.node, seen) for w in re.findall(r"\w+", str(n.args))}

    def check(self) -> None:
        if not self.results:
            raise GraphError("a query needs a result")

    def run(self, optimize: bool = True, budget: int | None = None) -> dict[str, DataFrame]:
        """budget: bytes of state that an operator may need by the estimate; a query that needs more is refused before it runs."""
        from traceflow.plans import capacity, lower, optimize as rules

        self.check()
        if budget is not None:
            capacity.refuse(self, budget)
        tops = {k: v.node for k, v in self.results.items()}
        if optimize:
            tops = {k: rules.rewrite(n)[0] for k, n in tops.items()}
        return lower.lower(tops, self.inputs())

    def batch(self) -> DataFrame:
        """All results in one typed table: result, and a struct column for each; those that fold a common input become branches of one scan and one aggregate."""
        from traceflow.plans import optimize as rules, shared

        self.check()
        return shared.fuse({k: rules.rewrite(v.node)[0] for k, v in self.results.items()}, self.inputs())

    def shared(self) -> DataFrame:
        """The same for folds over one common input, with keys as JSON and measures as a map."""
        from traceflow.plans import optimize as rules, shared

        self.check()
        return shared.as_maps({k: rules.rewrite(v.node)[0] for k, v in self.results.items()}, self.inputs())

    def explain(self) -> str:
        from traceflow.plans import ir, optimize as rules

        out = []
        for k, v in self.results.items():
            new, trace = rules.rewrite(v.node)
            out += [f"== {k} ==", ir.show(v.node), "-- rewrites: " + (", ".join(trace) or "none"), ir.show(new)]
        return "\n".join(out)

    def size(self) -> int:
        seen: set[Node] = set()
        return sum(len(walk(v.node, seen)) for v in self.results.values())


def interleave(*flows: Flow) -> Flow:
    """Several streams of one type as one; a record that two branches let pass appears twice."""
    first = flows[0]
    if any(f.graph is not first.graph for f in flows):
        raise GraphError("streams of different sources cannot be combined")
    if any(f.fields != first.fields or f.keys != first.keys or f.window != first.window for f in flows):
        raise GraphError("interleaved streams must have one type")
    return first._next(node("interleave", *[f.node for f in flows]))
