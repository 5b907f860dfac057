"""Depth-first search of sequences and tries in one host graph.

A sequence is a tuple of entries ``(label, parent, code, back)``: ``parent`` is the position (from 0) of the earliest placed
neighbour, -1 for the first entry; ``code`` the edge to it; ``back`` pairs ``(position, code)`` of all other earlier
neighbours.  ``steps`` counts label comparisons, the same way in every method.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np


class Host:
    """A graph to search in.  In a directed one a neighbour's code is even where the edge goes out and odd where it comes in,
    and two vertices have an edge in one direction at most."""

    __slots__ = ("labels", "adjacent", "by_label", "steps", "directed", "_links", "_starts")

    def __init__(self, labels: list, nbrs: list, directed: bool = False):
        self._set(labels, [dict((x["to"], x["code"]) if isinstance(x, dict) else (x[0], x[1]) for x in row) for row in nbrs], directed)

    @classmethod
    def of(cls, labels: list, adjacent: list[dict], directed: bool = False) -> "Host":
        """A host from its adjacency as it is kept: for each vertex a map from neighbour to code."""
        host = cls.__new__(cls)
        host._set(labels, adjacent, directed)
        return host

    def _set(self, labels: list, adjacent: list[dict], directed: bool) -> None:
        self.labels = labels
        self.directed = directed
        self.adjacent = adjacent
        self.by_label: dict = {}
        for v, lab in enumerate(labels):
            self.by_label.setdefault(lab, []).append(v)
        self.steps = 0
        self._links: dict = {}
        self._starts: dict = {}

    def links(self, v: int) -> dict:
        """The neighbours of ``v`` by label, each with its place among all of them, counted from 1: the label comparisons that
        a walk along the neighbours has made when it is there."""
        got = self._links.get(v)
        if got is None:
            got, labels = {}, self.labels
            for at, u in enumerate(self.adjacent[v], 1):
                got.setdefault(labels[u], []).append((at, u))
            self._links[v] = got
        return got

    def starts(self, label, entry: tuple) -> tuple[list, int]:
        """The mappings of a first entry of ``label`` and an ``entry`` that follows it, in the order of a search, each with the
        steps of the two entries before it; and the steps of all.  Kept, for many sequences start alike."""
        got = self._starts.get((label, entry))
        if got is None:
            found = self.by_label.get(label, ())
            out, steps, (second, _, code, back) = [], len(found) or 1, entry
            for v in found:
                for place, u in self.links(v).get(second, ()):
                    if u != v and self.adjacent[u][v] == code and not back:
                        out.append((v, u, steps + place))
                steps += len(self.adjacent[v])
            got = self._starts[label, entry] = out, steps
        return got

    def candidates(self, entry: tuple, mapping: tuple) -> Iterator[int]:
        """Host vertices that the entry can take after ``mapping``."""
        label, parent, code, back = entry
        if parent < 0:
            found = self.by_label.get(label, ())
            self.steps += max(1, len(found))
            for v in found:
                if v not in mapping:
                    yield v
            return
        adjacent = self.adjacent
        at, seen = mapping[parent], 0
        for place, v in self.links(at).get(label, ()):
            self.steps += place - seen
            seen = place
            if v not in mapping:
                row = adjacent[v]
                if row[at] != code:
                    continue
                for p, k in back:
                    if row.get(mapping[p]) != k:
                        break
                else:
                    yield v
        self.steps += len(adjacent[at]) - seen


def adjacency(nbrs) -> list[list[dict]]:
    """The adjacency of each row of an Arrow column of packed neighbours, without an object for each neighbour."""
    flat = nbrs.flatten()  # one row for each vertex
    links = flat.flatten()
    to, code = (links.field(name).to_pylist() for name in ("to", "code"))
    lengths = flat.value_lengths().to_pylist()
    maps, lo = [], 0
    for n in lengths:
        maps.append(dict(zip(to[lo : lo + n], code[lo : lo + n])))
        lo += n
    out, lo = [], 0
    for n in nbrs.value_lengths().to_pylist():
        out.append(maps[lo : lo + n])
        lo += n
    return out


def mappings(sequence: tuple, host: Host, start: tuple = (), induced: bool = False) -> Iterator[tuple]:
    """All injective mappings of the sequence that extend ``start``; ``induced``: non-neighbours stay so."""
    if len(start) == len(sequence):
        yield start
        return
    entry = sequence[len(start)]
    linked = None
    for v in host.candidates(entry, start):
        if induced:
            if linked is None:
                linked = {p for p, _ in entry[3]} | {entry[1]}
            if any(p not in linked and start[p] in host.adjacent[v] for p in range(len(start))):
                continue
        yield from mappings(sequence, host, (*start, v), induced)


def contains(sequence: tuple, host: Host, induced: bool = False) -> bool:
    """Whether the sequence has a mapping; as many steps as the first of ``mappings`` takes."""
    if induced:
        return next(mappings(sequence, host, (), True), None) is not None
    adjacent, links, n = host.adjacent, host.links, len(sequence)
    if n < 2 or sequence[1][1] != 0:
        placed, first, total = [], [()], 0
    else:
        first, total = host.starts(sequence[0][0], sequence[1])
    steps = 0

    def go(depth: int) -> bool:
        nonlocal steps
        if depth == n:
            return True
        label, parent, code, back = sequence[depth]
        if parent < 0:
            found = host.by_label.get(label, ())
            steps += len(found) or 1
            for v in found:
                if v not in placed:
                    placed.append(v)
                    if go(depth + 1):
                        return True
                    placed.pop()
            return False
        at = placed[parent]
        for place, v in links(at).get(label, ()):
            if v not in placed:
                row = adjacent[v]
                if row[at] != code:
                    continue
                for p, k in back:
                    if row.get(placed[p]) != k:
                        break
                else:
                    placed.append(v)
                    if go(depth + 1):
                        steps += place
                        return True
                    placed.pop()
        steps += len(adjacent[at])
        return False

    for start in first:
        placed = list(start[:2])
        if go(len(placed)):
            host.steps += steps + (start[2] if start else 0)
            return True
    host.steps += steps + total
    return False


def resumed(sequence: tuple, host: Host, first: tuple) -> Iterator[tuple]:
    """The mappings that ``mappings`` yields from ``first`` on, ``first`` included, without searching what lies before it."""

    def go(mapping: tuple, bound: bool) -> Iterator[tuple]:
        depth = len(mapping)
        if depth == len(sequence):
            yield mapping
            return
        for v in host.candidates(sequence[depth], mapping):
            if bound:
                if v != first[depth]:
                    continue
                yield from go((*mapping, v), True)
                bound = False
            else:
                yield from go((*mapping, v), False)

    yield from go((), bool(first))


class Trie:
    """Prefix tree of sequences: ``kids`` by entry, ``ends`` the graphs that end here.  Searches use its ``flat`` form."""

    __slots__ = ("kids", "ends", "made")

    def __init__(self):
        self.kids: dict[tuple, Trie] = {}
        self.ends: list[int] = []
        self.made: Flat | None = None

    def add(self, sequence: tuple, graph: int) -> None:
        self.made = None
        node = self
        for entry in sequence:
            kid = node.kids.get(entry)
            if kid is None:
                kid = node.kids[entry] = Trie()
            node = kid
        node.ends.append(graph)

    def flat(self) -> "Flat":
        if self.made is None:
            self.made = Flat(self)
        return self.made

    def walk(self, depth: int = 0, parent=None, entry=None):
        """``(node, depth, parent node, entry)`` of every node below the root."""
        if depth:
            yield self, depth, parent, entry
        for e, kid in self.kids.items():
            yield from kid.walk(depth + 1, self, e)


class Flat:
    """A trie as lists by node number, depth first.  ``names`` are its graphs in that order, so the graphs below a node are the
    places ``lo`` to ``hi``.  The kids of a node that follow one position are a family: ``plan`` has ``(position, family, kids
    by label)`` for each.  ``live`` counts the graphs below a node that are not found or ruled out, ``lively`` the kids of a
    family that have some and ``below`` the graphs under them."""

    __slots__ = ("names", "ends", "up", "family", "plan", "lo", "hi", "live", "lively", "below", "numbers", "end")

    def __init__(self, root: Trie):
        self.names, self.ends, self.end, self.up, self.family, self.plan, self.lively, lo, hi = [], [], [], [], [], [], [], [], []
        backs: dict = {}  # equal entries share their pairs

        def add(node: Trie, up: int, family: int) -> int:
            me, at = len(self.ends), len(self.names)
            self.names += node.ends
            self.end += [me] * len(node.ends)
            self.ends.append(range(at, len(self.names)) if node.ends else ())
            self.up.append(up)
            self.family.append(family)
            lo.append(at)
            hi.append(0)
            plan: dict = {}
            self.plan.append(())
            for (label, parent, code, back), kid in node.kids.items():
                if parent not in plan:
                    plan[parent] = (parent, len(self.lively), {})
                    self.lively.append(0)
                _, number, by_label = plan[parent]
                self.lively[number] += 1
                by_label.setdefault(label, []).append((code, backs.setdefault(back, back), add(kid, me, number)))
            if plan:
                self.plan[me] = tuple(plan.values())
            hi[me] = len(self.names)
            return me

        add(root, -1, -1)
        self.lo, self.hi = np.array(lo), np.array(hi)
        self.live = (self.hi - self.lo).tolist()
        self.numbers = np.array(self.family[1:], np.int64)
        self.below = np.bincount(self.numbers, self.live[1:], len(self.lively)).astype(np.int64).tolist() if self.lively else []

    def opened(self, mask: int) -> tuple[list, list, list]:
        """``live``, ``lively`` and ``below`` with the graphs at the places in ``mask`` alone."""
        n = len(self.names)
        bits = np.unpackbits(np.frombuffer(mask.to_bytes(-(-n // 8), "little"), np.uint8), count=n, bitorder="little")
        places = np.flatnonzero(bits)
        if len(places) * 40 < max(1280, len(self.up)):
            live, lively, below, up, family, end = [0] * len(self.up), [0] * len(self.lively), [0] * len(self.lively), self.up, self.family, self.end
            for at in places.tolist():
                node = end[at]
                while node > 0:
                    number = family[node]
                    if not live[node]:
                        lively[number] += 1
                    below[number] += 1
                    live[node] += 1
                    node = up[node]
                live[0] += 1
            return live, lively, below
        total = np.concatenate([[0], np.cumsum(bits, dtype=np.int64)])
        live = total[self.hi] - total[self.lo]
        lively, below = (np.bincount(self.numbers, x, len(self.lively)).astype(np.int64).tolist() for x in (live[1:] > 0, live[1:]))
        return live.tolist(), lively, below

    def mask(self, open_) -> int:
        """The places of the graphs in ``open_``."""
        return sum(1 << i for i, g in enumerate(self.names) if g in open_)


def alone(flat: "Flat", host: Host, open_: int | None = None) -> list[int]:
    """The places of the sequences that the host contains, among those of the bits in ``open_``.  All are searched in one walk, and
    steps are those of a search for each alone: a sequence that is not yet found takes the comparisons of every walk along
    neighbours for its next entry, and of the walks in which it is found those up to its place."""
    mask = (1 << len(flat.names)) - 1 if open_ is None else open_
    with Sweep(flat, host, mask if open_ is not None and mask.bit_count() < len(flat.names) else None) as sweep:
        live, up, family_of = sweep.live, flat.up, flat.family
        if not live[0]:
            return []
        below = sweep.below
        ends, plan, adjacent, by_host, known, seen = flat.ends, flat.plan, host.adjacent, host.by_label, host._links, sweep.seen
        steps = 0

        def down(node: int, mapping: tuple, saved: int) -> None:
            """``saved``: comparisons that a sequence found here leaves out in the walks above."""
            nonlocal steps
            for at in ends[node]:
                if at not in seen and mask >> at & 1:
                    seen.add(at)
                    steps -= saved
                    n = node
                    while n > 0:
                        live[n] -= 1
                        below[family_of[n]] -= 1
                        n = up[n]
                    live[0] -= 1
            for parent, number, by_label in plan[node]:
                if not below[number]:
                    continue
                if parent < 0:
                    for label, kids in by_label.items():
                        found = by_host.get(label, ())
                        for _, _, kid in kids:
                            steps += live[kid] * (len(found) or 1)
                            for v in found:
                                if not live[kid]:
                                    break
                                if v not in mapping:
                                    down(kid, (*mapping, v), saved)
                    continue
                at = mapping[parent]
                there, degree = known.get(at) or host.links(at), len(adjacent[at])
                steps += below[number] * degree
                few, many = (by_label, there) if len(by_label) <= len(there) else (there, by_label)
                for label in few:
                    if label not in many:
                        continue
                    places = there[label]
                    for code, back, kid in by_label[label]:
                        if not live[kid]:
                            continue
                        for place, v in places:
                            if v not in mapping:
                                row = adjacent[v]
                                if row[at] != code:
                                    continue
                                for p, k in back:
                                    if row.get(mapping[p]) != k:
                                        break
                                else:
                                    down(kid, (*mapping, v), saved + degree - place)
                                    if not live[kid]:
                                        break

        down(0, (), 0)
        host.steps += steps
        found = list(seen)
        if not sweep.own:
            for at in found:
                n = flat.end[at]
                while n > 0:
                    live[n] += 1
                    below[family_of[n]] += 1
                    n = up[n]
                live[0] += 1
            seen.clear()
        return found


class Sweep:
    """One host's search of a trie, from any number of starting mappings.  ``open_``: the graphs to look for, as a set or as a
    number with a bit for each place; ``None`` for all.  ``kept`` takes the mapping with which each graph is found."""

    __slots__ = ("flat", "host", "found", "seen", "live", "lively", "below", "own", "mask", "kept")

    def __init__(self, root: "Trie | Flat", host: Host, open_: "set | int | None" = None, kept: dict | None = None):
        self.flat = flat = root.flat() if isinstance(root, Trie) else root
        self.host, self.found, self.seen, self.kept = host, [], set(), kept
        every = len(flat.names)
        if open_ is not None and not isinstance(open_, int):
            open_ = None if len(open_) >= every and all(g in open_ for g in flat.names) else flat.mask(open_)
        elif open_ is not None and open_.bit_count() == every:
            open_ = None
        self.mask, self.own = open_, open_ is not None
        self.live, self.lively, self.below = flat.opened(open_) if self.own else (flat.live, flat.lively, flat.below)

    def _shift(self, node: int, by: int) -> None:
        """Changes the count of live graphs on the way up from a node."""
        live, lively, up, family = self.live, self.lively, self.flat.up, self.flat.family
        while node >= 0:
            was = live[node]
            live[node] = was + by
            if node and (not was or not was + by):
                lively[family[node]] += by
            node = up[node]

    def run(self, mapping: tuple) -> None:
        """A graph is found with its first mapping; a subtree without live graphs is not entered.  Steps are those of a walk
        along all neighbours for each live kid, as in ``Host.candidates``."""
        live, lively, host = self.live, self.lively, self.host
        if not live[0]:
            return
        ends, plan, adjacent, by_host, known = self.flat.ends, self.flat.plan, host.adjacent, host.by_label, host._links
        steps = 0

        def down(node: int, mapping: tuple) -> None:
            nonlocal steps
            if ends[node]:
                self._reach(node, mapping)
            for parent, family, by_label in plan[node]:
                left = lively[family]  # a kid's subtree changes its own count alone
                if not left:
                    continue
                if parent < 0:
                    for label, kids in by_label.items():
                        if label in by_host:
                            found = by_host[label]
                            for _, _, kid in kids:
                                if live[kid]:
                                    left -= 1
                                    steps += len(found)
                                    for v in found:
                                        if v not in mapping:
                                            down(kid, (*mapping, v))
                                            if not live[kid]:
                                                break
                    steps += left
                    continue
                at = mapping[parent]
                there, degree = known.get(at) or host.links(at), len(adjacent[at])
                steps += left * degree
                few, many = (by_label, there) if len(by_label) <= len(there) else (there, by_label)
                for label in few:
                    if label not in many:
                        continue
                    places = there[label]
                    for code, back, kid in by_label[label]:
                        if not live[kid]:
                            continue
                        for place, v in places:
                            if v not in mapping:
                                row = adjacent[v]
                                if row[at] != code:
                                    continue
                                for p, k in back:
                                    if row.get(mapping[p]) != k:
                                        break
                                else:
                                    down(kid, (*mapping, v))
                                    if not live[kid]:
                                        steps += place - degree
                                        break

        down(0, mapping)
        host.steps += steps

    def _reach(self, node: int, mapping: tuple) -> None:
        for at in self.flat.ends[node]:
            if at not in self.seen and (self.mask is None or self.mask >> at & 1):
                self.seen.add(at)
                self.found.append(self.flat.names[at])
                if self.kept is not None:
                    self.kept[self.flat.names[at]] = mapping
                self._shift(node, -1)

    def __enter__(self) -> "Sweep":
        return self

    def __exit__(self, *_) -> None:
        if not self.own:
            for at in self.seen:
                self._shift(self.flat.end[at], 1)


def search_trie(root: "Trie | Flat", host: Host, mapping: tuple, open_: "set | None", found: set) -> None:
    """Moves from ``open_`` to ``found`` the graphs of the trie that extend ``mapping``; ``None``: all are open."""
    with Sweep(root, host, open_) as sweep:
        sweep.run(mapping)
        found.update(sweep.found)
        if open_ is not None:
            open_.difference_update(sweep.found)
