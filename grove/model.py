"""Schemas, schemes and the twig pattern.

A document is a rooted ordered tree kept as rows of ELEMENTS with region labels: one counter
per document, an inner element takes a tick when it opens and one when it closes, a leaf takes one
tick for both; the root has level 1. Then b is below a exactly if b starts after a and ends before it.
"""

from __future__ import annotations

import enum
import re
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

ELEMENTS = "doc_id long, start_pos long, end_pos long, level int, tag string, parent_start long, path string, anc array<long>, node_key string, value string"
SEP = "/"


class Scheme(enum.Enum):
    """How elements are cut into document-ordered streams, coarse to fine."""

    TAG = "tag"
    TAG_LEVEL = "tag_level"
    PREFIX_PATH = "prefix_path"
    BISIM = "bisim"


@dataclass(frozen=True)
class Custom:
    """A scheme of the user's: a column of ELEMENTS that names streams, and which streams may hold what below which.

    related(parent label, child label, axis) sees the labels as dicts (stream_id, tag, level, path of the first element); by
    default every pair qualifies. A stream must have one tag; check_custom tests it.
    """

    column: str
    related: Callable[[dict, dict, str], bool] = lambda parent, child, axis: True


@dataclass(frozen=True)
class Node:
    tag: str
    axis: str = "ad"  # edge to the parent: pc or ad
    children: tuple[Node, ...] = ()
    value: str | None = None


@dataclass(frozen=True)
class Twig:
    """A tree pattern; nodes are known by their tags, which may not repeat."""

    root: Node
    text: str = field(default="", compare=False)

    @cached_property
    def _order(self) -> tuple[Node, ...]:
        out, todo = [], [self.root]
        while todo:
            n = todo.pop(0)
            out.append(n)
            todo = [*n.children, *todo]
        return tuple(out)

    @cached_property
    def shape(self) -> tuple[dict, dict, dict]:
        """Nodes by tag, parents by tag, and tags of the leaves below each tag: what every run of a cursor join asks for."""
        return {n.tag: n for n in self._order}, self.parent_of(), {n.tag: [x.tag for x in Twig(n).leaves()] for n in self._order}

    def nodes(self) -> list[Node]:
        return list(self._order)

    @property
    def tags(self) -> list[str]:
        return [n.tag for n in self._order]

    def parent_of(self) -> dict[str, Node]:
        return {c.tag: n for n in self.nodes() for c in n.children}

    def edges(self) -> list[tuple[str, str, str]]:
        return [(n.tag, c.tag, c.axis) for n in self.nodes() for c in n.children]

    def leaves(self) -> list[Node]:
        return [n for n in self.nodes() if not n.children]

    def branches(self) -> list[Node]:
        return [n for n in self.nodes() if len(n.children) > 1]

    def path_to(self, tag: str) -> list[Node]:
        parent, at = self.parent_of(), next(n for n in self.nodes() if n.tag == tag)
        out = [at]
        while out[0].tag in parent:
            out.insert(0, parent[out[0].tag])
        return out

    def validate(self, allow_repeats: bool = False) -> Twig:
        """A repeated tag is refused; with allow_repeats it is kept, for the binary decomposition and brute force (see renamed)."""
        if allow_repeats:
            return self
        if len(set(self.tags)) != len(self.tags):
            raise ValueError(f"a tag repeats in {self.text or self.tags}")
        return self

    def classes(self) -> set[str]:
        """path, ad_only, pc_only, one_branch, or other."""
        axes = {a for _, _, a in self.edges()}
        out = set()
        if not self.branches():
            out.add("path")
        if axes <= {"ad"}:
            out.add("ad_only")
        if axes <= {"pc"}:
            out.add("pc_only")
        if len(self.branches()) == 1:
            out.add("one_branch")
        return out or {"other"}


_TOKEN = re.compile(r'\s*(//|/|\[|\]|=|"[^"]*"|[@\w.-]+)')


def renamed(twig: Twig) -> tuple[Twig, dict[str, str]]:
    """The twig with a number behind each further node of a tag, and the tag of each name."""
    seen: dict[str, int] = {}
    names: dict[str, str] = {}

    def copy(n: Node) -> Node:
        seen[n.tag] = seen.get(n.tag, 0) + 1
        name = n.tag if seen[n.tag] == 1 else f"{n.tag}_{seen[n.tag]}"
        names[name] = n.tag
        return Node(name, n.axis, tuple(copy(c) for c in n.children), n.value)

    return Twig(copy(twig.root), twig.text), names


def parse_twig(text: str, allow_repeats: bool = False) -> Twig:
    """Parses names joined by / (child) and // (descendant) with nested predicates [..], and ="v" on a node."""
    tokens, at = [], 0
    while at < len(text.rstrip()):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"cannot read {text[at:]!r}")
        tokens.append(m[1])
        at = m.end()
    pos = 0

    def take(kind=None):
        nonlocal pos
        if pos < len(tokens) and (kind is None or tokens[pos] in kind):
            pos += 1
            return tokens[pos - 1]
        return None

    def steps(first: str) -> Node:
        name = take()
        if name is None or not re.match(r"[@\w]", name):
            raise ValueError(f"a name is missing in {text!r}")
        kids, value = [], None
        while True:
            if take(("[",)):
                kids.append(steps({"//": "ad"}.get(take(("/", "//")) or "/", "pc")))
                if not take(("]",)):
                    raise ValueError(f"a bracket is open in {text!r}")
            elif take(("=",)):
                value = (take() or "").strip('"')
            else:
                break
        axis = take(("/", "//"))
        if axis:
            kids.append(steps("ad" if axis == "//" else "pc"))
        return Node(name, first, tuple(kids), value)

    take(("/", "//"))
    out = Twig(steps("ad"), text)
    if pos != len(tokens):
        raise ValueError(f"{tokens[pos:]} is left over in {text!r}")
    return out.validate(allow_repeats)


def is_optimal(scheme: Scheme, twig: Twig) -> bool:
    """Whether the multi-stream join on the scheme never emits a redundant path for the twig's class."""
    kinds = twig.classes()
    if "path" in kinds or scheme is Scheme.BISIM:
        return True
    good = {Scheme.TAG: {"ad_only"}, Scheme.TAG_LEVEL: {"ad_only", "pc_only"}, Scheme.PREFIX_PATH: {"ad_only", "pc_only", "one_branch"}}
    return bool(kinds & good[scheme])
