"""Canonical codes of small labelled graphs."""

from __future__ import annotations

from functools import lru_cache
from itertools import permutations, product

from graphsieve.functions.kernel import Host


@lru_cache(maxsize=200_000)
def canonical(labels: tuple, edges: tuple, directed: bool = False) -> str:
    """The least text among the orders that sort vertices by (label, degree); ``edges``: ``(a, b, code)``.  Text:
    labels joined by ``,``, then ``|`` (``|>`` for directed graphs), then edges ``a-b`` (with ``:code`` if not 0) joined by ``,``."""
    n = len(labels)
    degree = [0] * n
    for a, b, _ in edges:
        degree[a] += 1
        degree[b] += 1
    classes: dict = {}
    for v in range(n):
        classes.setdefault((labels[v], degree[v]), []).append(v)
    best = None
    for parts in product(*(permutations(classes[k]) for k in sorted(classes))):
        at = {v: i for i, v in enumerate(v for p in parts for v in p)}
        got = sorted((at[a], at[b], c) if at[a] < at[b] else (at[b], at[a], c ^ 1 if directed else c) for a, b, c in edges)
        if best is None or got < best:
            best = got
    names = [k[0] for k in sorted(classes) for _ in classes[k]]
    return ",".join(names) + ("|>" if directed else "|") + ",".join(f"{a}-{b}" + (f":{c}" if c else "") for a, b, c in best or [])


def from_code(code: str) -> Host:
    names, _, edges = code.partition("|")
    labels, directed = names.split(","), edges.startswith(">")
    nbrs: list[list] = [[] for _ in labels]
    for e in filter(None, edges.removeprefix(">").split(",")):
        ends, _, c = e.partition(":")
        a, b = map(int, ends.split("-"))
        nbrs[a].append((b, int(c or 0)))
        nbrs[b].append((a, int(c or 0) ^ 1 if directed else int(c or 0)))
    return Host(labels, nbrs, directed)


def induced_code(graph: Host, vertices: tuple) -> str:
    at = {v: i for i, v in enumerate(vertices)}
    edges = tuple((at[u], at[v], c) for u in vertices for v, c in graph.adjacent[u].items() if v in at and u < v)
    return canonical(tuple(graph.labels[v] for v in vertices), edges, graph.directed)


def induced_form(graph: Host, vertices: tuple) -> tuple:
    """Labels and edges of the part in an order that any isomorphic part has too.  Colours are refined by those of the neighbours
    before orders are compared, so it is found sooner than a code; its order is another."""
    at, adjacent = {v: i for i, v in enumerate(vertices)}, graph.adjacent
    links = tuple([tuple([(at[u], c) for u, c in adjacent[v].items() if u in at]) for v in vertices])
    return _form(tuple([graph.labels[v] for v in vertices]), links)


@lru_cache(maxsize=200_000)
def _form(labels: tuple, links: tuple) -> tuple:
    colour, n = labels, 0
    while True:
        raw = [(colour[v], tuple(sorted([(colour[u], c) for u, c in own]))) for v, own in enumerate(links)]
        rank = {x: i for i, x in enumerate(sorted(set(raw)))}
        colour = [rank[x] for x in raw]
        if len(rank) == n or len(rank) == len(labels):
            break
        n = len(rank)
    classes: list = [[] for _ in rank]
    for v, k in enumerate(colour):
        classes[k].append(v)
    best = None
    for parts in product(*map(permutations, classes)):
        at = {v: i for i, v in enumerate(v for p in parts for v in p)}
        got = sorted([(at[v], at[u], c) for v, own in enumerate(links) for u, c in own if at[v] < at[u]])
        if best is None or got < best:
            best = got
    return tuple([labels[v] for own in classes for v in own]), tuple(best)


def components(graph: Host) -> list[tuple]:
    """The connected vertex sets that no edge leaves."""
    out, seen = [], set()
    for v in range(len(graph.labels)):
        if v not in seen:
            own, stack = {v}, [v]
            while stack:
                for u in graph.adjacent[stack.pop()]:
                    if u not in own:
                        own.add(u)
                        stack.append(u)
            seen |= own
            out.append(tuple(sorted(own)))
    return out


def without_one(graph: Host, vertices: tuple) -> list[tuple]:
    """The connected sets of one vertex less than the connected set ``vertices``."""
    out, adjacent = [], graph.adjacent
    for gone in vertices:
        left = set(vertices)
        left.discard(gone)
        stack = [left.pop()] if left else []
        while stack:
            near = left & adjacent[stack.pop()].keys()
            left -= near
            stack += near
        if not left:
            out.append(tuple(v for v in vertices if v != gone))
    return out


def connected_subsets(graph: Host, size: int, below: set | None = None) -> set[tuple]:
    """Connected vertex sets of ``size``; ``below``: only through sets whose codes are in it."""
    level = {(v,) for v in range(len(graph.labels))}
    for _ in range(size - 1):
        if below is not None:
            level = {s for s in level if induced_code(graph, s) in below}
        level = {tuple(sorted((*s, v))) for s in level for u in s for v in graph.adjacent[u] if v not in s}
    return level


def is_connected(graph: Host) -> bool:
    seen, stack = {0} if graph.labels else set(), [0] if graph.labels else []
    while stack:
        for v in graph.adjacent[stack.pop()]:
            if v not in seen:
                seen.add(v)
                stack.append(v)
    return len(seen) == len(graph.labels)


def sub_codes(code: str) -> set[str]:
    """Codes of the connected induced parts with one vertex less."""
    g = from_code(code)
    n = len(g.labels)
    out = set()
    for gone in range(n):
        left = tuple(v for v in range(n) if v != gone)
        if n > 1:
            text = induced_code(g, left)
            if is_connected(from_code(text)):
                out.add(text)
    return out
