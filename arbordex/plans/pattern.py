"""Tree patterns: nodes with labels or ``*``, child and descendant edges, keyword and value conditions.

Text grammar: ``order[//part]//supplier[word(000000007)]``, ``turn[role='user']//line``, ``article[/title word(a)]``,
``*[word(w)]/p``, ``order//supplier//word(w)``. Inside brackets a path without a leading slash is a child.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

_TOKEN = re.compile(r"\s*(//|/|\[|\]|=|'[^']*'|word\([^)]*\)|\*|@?[\w.:-]+)")


@dataclass(frozen=True)
class Node:
    """A label node; ``words`` must occur at or below it, ``value`` must be its own text."""

    label: str
    axis: str = "desc"
    words: tuple[str, ...] = ()
    value: str | None = None
    children: tuple[Node, ...] = field(default=())

    def child(self, other: Node) -> Node:
        return replace(self, children=(*self.children, replace(other, axis="child")))

    def desc(self, other: Node) -> Node:
        return replace(self, children=(*self.children, replace(other, axis="desc")))

    def contains(self, word: str) -> Node:
        return replace(self, words=(*self.words, word.lower()))

    def equals(self, value: str) -> Node:
        return replace(self, value=value)


def node(label: str) -> Node:
    return Node(label)


class _Reader:
    def __init__(self, text: str):
        self.tokens, at = [], 0
        while at < len(text.rstrip()):
            m = _TOKEN.match(text, at)
            if not m:
                raise ValueError(f"can't read the pattern at: {text[at:]}")
            self.tokens.append(m[1])
            at = m.end()
        self.at = 0

    def peek(self) -> str | None:
        return self.tokens[self.at] if self.at < len(self.tokens) else None

    def take(self) -> str:
        if self.at >= len(self.tokens):
            raise ValueError("the pattern ends too early")
        self.at += 1
        return self.tokens[self.at - 1]

    def path(self, axis: str) -> Node:
        here = Node(self.take(), axis)
        while (t := self.peek()) is not None and t != "]":
            if t == "[":
                self.take()
                here = self.condition(here)
                if self.take() != "]":
                    raise ValueError("a bracket is not closed")
            elif t == "=":
                self.take()
                here = here.equals(self.take().strip("'"))
            elif t.startswith("word("):
                here = here.contains(self.take()[5:-1].strip())
            elif t in ("/", "//"):
                self.take()
                if self.peek().startswith("word("):
                    here = here.contains(self.take()[5:-1].strip())
                else:
                    nxt = self.path("child" if t == "/" else "desc")
                    return replace(here, children=(*here.children, nxt))
            else:
                raise ValueError(f"unexpected {t!r}")
        return here

    def condition(self, here: Node) -> Node:
        t = self.peek()
        if t.startswith("word("):
            return here.contains(self.take()[5:-1].strip())
        if t == "=":
            self.take()
            return here.equals(self.take().strip("'"))
        axis = "child"
        if t in ("/", "//"):
            axis = "child" if self.take() == "/" else "desc"
        return replace(here, children=(*here.children, self.path(axis)))


def parse(text: str) -> Node:
    reader = _Reader(text)
    axis = "desc"
    if reader.peek() in ("/", "//"):
        axis = "child" if reader.take() == "/" else "desc"
    root = reader.path(axis)
    if reader.peek() is not None:
        raise ValueError(f"unexpected {reader.peek()!r}")
    return root


@dataclass(frozen=True)
class Flat:
    """One node of a flattened pattern: its number, term, parent's number and axis ('or_self' for keywords)."""

    n: int
    kind: str
    term: str
    parent: int | None
    axis: str
    value: str | None = None


def flatten(root: Node) -> list[Flat]:
    """Nodes in document order of the pattern, label nodes first numbered as they come; keywords are leaves of their own."""
    out: list[Flat] = []

    def visit(x: Node, parent: int | None) -> None:
        n = len(out)
        out.append(Flat(n, "L", x.label, parent, x.axis, x.value))
        for w in x.words:
            out.append(Flat(len(out), "W", w, n, "or_self"))
        for c in x.children:
            visit(c, n)

    visit(root, None)
    return out


def labels(root: Node) -> set[str]:
    return {f.term for f in flatten(root) if f.kind == "L" and f.term != "*"}
