"""The operator graph: immutable nodes that compare by content, so equal operators on equal input are one node."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Node:
    kind: str
    args: tuple
    kids: tuple[Node, ...] = ()

    def arg(self, name: str):
        return dict(self.args).get(name)

    def having(self, **changes) -> Node:
        return Node(self.kind, tuple(sorted((dict(self.args) | changes).items())), self.kids)

    def over(self, *kids: Node) -> Node:
        return Node(self.kind, self.args, kids)


def node(kind: str, *kids: Node, **args) -> Node:
    return Node(kind, tuple(sorted(args.items())), kids)


def walk(top: Node, seen: set[Node] | None = None) -> list[Node]:
    """Every distinct node, inputs first."""
    seen, out = set() if seen is None else seen, []
    stack = [(top, False)]
    while stack:
        n, ready = stack.pop()
        if ready:
            out.append(n)
        elif n not in seen:
            seen.add(n)
            stack.append((n, True))
            stack += [(k, False) for k in n.kids]
    return out


def show(top: Node, depth: int = 0) -> str:
    line = "  " * depth + top.kind + " " + ", ".join(f"{k}={v}" for k, v in top.args if v is not None)
    return "\n".join([line, *[show(k, depth + 1) for k in top.kids]])
