"""Bracket notation of trees: braces hold sets, angle brackets lists, ``label:`` names a bracket."""

from __future__ import annotations

import re

_TOKEN = re.compile(r"\s*([{}<>\[\],:]|[^{}<>\[\],:]+)")


# The signs that keys of patterns are put together with.
SIGNS = "|,:/<>"


def escape(label: str) -> str:
    """A label as it stands in paths and items: signs that join them are written %xx."""
    return "".join(f"%{ord(x):02X}" if x in SIGNS + "%" else x for x in label)


def unescape(text: str) -> str:
    return re.sub("%([0-9A-F]{2})", lambda m: chr(int(m[1], 16)), text)


class Node:
    """A tree node: kind S (member of a set) or L (of a list), label None if anonymous."""

    def __init__(self, label: str | None, kind: str = "S", inner: str | None = None):
        self.label, self.kind, self.inner, self.children = label, kind, inner, []


def parse(text: str) -> Node:
    """The tree of a bracket text; square brackets around the whole are decoration.

    A text that is a bare bracket has an anonymous root. Malformed text raises ValueError.
    """
    tokens = [t.strip() for t in _TOKEN.findall(text) if t.strip()]
    tokens = [t for t in tokens if t not in "[]"]
    at = 0

    def take(want: str | None = None) -> str:
        nonlocal at
        if at >= len(tokens) or (want and tokens[at] != want):
            raise ValueError(f"expected {want or 'more'} at token {at} of {text!r}")
        at += 1
        return tokens[at - 1]

    def element(kind: str) -> Node:
        label = None
        if tokens[at : at + 1] and tokens[at] not in "{}<>,:":
            label = take()
            if tokens[at : at + 1] != [":"]:
                return Node(label, kind)
            take(":")
        opening = take()
        if opening not in "{<":
            raise ValueError(f"expected a bracket, found {opening!r} in {text!r}")
        closing, inner = ("}", "S") if opening == "{" else (">", "L")
        node = Node(label, kind, inner)
        while tokens[at : at + 1] != [closing]:
            if tokens[at : at + 1] == [","]:
                take(",")
                continue
            node.children.append(element(inner))
        take(closing)
        return node

    root = element("S")
    if at != len(tokens):
        raise ValueError(f"text after the tree in {text!r}")
    return root


def format(node: Node) -> str:
    """Bracket text with sets in lexicographic order of their texts."""
    if not node.children and node.inner is None:
        return node.label or "{}"
    inside = [format(c) for c in node.children]
    body = "{" + ", ".join(sorted(inside)) + "}" if node.inner != "L" else "<" + ", ".join(inside) + ">"
    return body if node.label is None else f"{node.label}: {body}"


def nodes(root: Node) -> list[dict]:
    """Depth-first node records. An anonymous root does not count as a level of its own."""
    out: list[dict] = []

    def visit(node: Node, parent: int | None, depth: int, order: int) -> None:
        me = len(out)
        out.append({"id": me, "parent": parent, "depth": depth, "ord": order, "kind": node.kind, "label": node.label, "is_leaf": not node.children})
        for i, child in enumerate(node.children):
            visit(child, me, depth + 1, i)

    visit(root, None, 0 if root.label is None else 1, 0)
    return out


def from_paths(paths: list[str]) -> Node:
    """The tree of parent-closed paths whose list members are written <label>."""
    top = Node(None, "S", "S")
    made = {"": top}
    for path in sorted(paths):
        above, _, last = path.rpartition("/")
        kind = "L" if last.startswith("<") else "S"
        node = Node(unescape(last.strip("<>")), kind)
        parent = made[above]
        parent.inner = kind
        parent.children.append(node)
        made[path] = node
    return top.children[0] if len(top.children) == 1 else top


def from_sequence(key: str) -> Node:
    """The tree of a depth-first item sequence such as ``S:a:1|S:b:2,S:c:2``.

    Levels that the sequence skips become anonymous nodes; a depth of a first item above one
    is taken as it is.
    """
    top = Node(None, "S", "S")
    stack = [(0, top)]
    base = None
    for item in re.split(r"[|,]", key):
        kind, label, depth = item[0], unescape(item[2:].rpartition(":")[0]), int(item.rpartition(":")[2])
        base = depth if base is None else base
        depth = max(1, depth - base + 1)
        while stack[-1][0] >= depth:
            stack.pop()
        node = Node(label, kind)
        stack[-1][1].inner = kind
        stack[-1][1].children.append(node)
        stack.append((depth, node))
    return top.children[0] if len(top.children) == 1 else top
