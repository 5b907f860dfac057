"""Search of all guests in a batch of hosts, by every method.

The fused plan builds a method's tries once, sends them (size-checked) to the tasks and searches each packed host in its
own row: no shuffle, and the rule that no suffix is probed before all prefixes were is kept inside the row.  The staged
plans keep guests distributed.  Every method returns the same answers; they differ in steps.
"""

from __future__ import annotations

import ast
import heapq
import marshal
import time
import weakref

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.functions.canon import canonical, components, from_code, induced_code, induced_form, without_one
from graphsieve.functions.kernel import Flat, Host, Sweep, Trie, adjacency, alone, contains, mappings, resumed, search_trie
from graphsieve.functions.sequence import decode, encode, order, with_prefix
from graphsieve.plans.index import MAX_LOCAL, Index, LocalIndex, feature_sequences, from_rows, guest_hosts, layered_trie, share_suffixes
from graphsieve.plans.lineage import cut, stored

RESULT = T.StructType([T.StructField("query_id", T.LongType()), T.StructField("answers", T.ArrayType(T.LongType())), T.StructField("candidates", T.LongType()), T.StructField("steps", T.LongType()), T.StructField("ns", T.LongType()), T.StructField("retests", T.LongType())])
METHODS = ("naive", "exclusion_filter", "split_forest", "group_test", "two_phase", "two_phase_no_witness", "layered", "layered_no_suffix", "layered_single_level", "layered_plain")


# ---- methods: each makes a function host -> (answers, candidates, retests) ----
def naive(index: LocalIndex):
    """Every guest alone.  Guests are looked up by the label of their first entry and by their other labels; one whose labels
    the host does not all have costs a step."""
    seqs: dict = {}
    for g, s in sorted(index.sequences().items()):
        seqs.setdefault(s[0][0], {}).setdefault(frozenset(e[0] for e in s), []).append((g, s))
    by_first = {a: list(own.items()) for a, own in seqs.items()}
    n = sum(len(x) for own in seqs.values() for x in own.values())

    def run(host: Host):
        own = host.by_label.keys()
        there = [each for a in host.by_label if a in by_first for need, each in by_first[a] if need <= own]
        host.steps += n - sum(map(len, there))
        return {g for each in there for g, s in each if contains(s, host)}, n, 0

    return run


class Bits:
    """Sets of guests as numbers, bit by bit; ``names`` are the guests in order."""

    def __init__(self, names):
        self.names = list(names)
        self.every = (1 << len(self.names)) - 1
        self._at: dict = {}

    def of(self, guests) -> int:
        if not self._at:
            self._at = {g: i for i, g in enumerate(self.names)}
        there = np.zeros(len(self.names), bool)
        there[[self._at[g] for g in guests if g in self._at]] = True
        return int.from_bytes(np.packbits(there, bitorder="little").tobytes(), "little")

    def places(self, mask: int) -> list[int]:
        bits = np.frombuffer(mask.to_bytes(-(-len(self.names) // 8), "little"), np.uint8)
        return np.flatnonzero(np.unpackbits(bits, bitorder="little")).tolist()

    def set(self, mask: int) -> set[int]:
        return {self.names[i] for i in self.places(mask)}

    def __getstate__(self):  # tasks read sets and make none
        return {"names": self.names, "every": self.every, "_at": {}}


def by_first_label(items, entry_of) -> list[tuple]:
    """``(label, items)``: searches that begin at the same label.  Where a host lacks the label each of them costs one step and
    fails, so they need not be started."""
    out: dict = {}
    for x in items:
        out.setdefault(entry_of(x)[0], []).append(x)
    return list(out.items())


def union(masks) -> int:
    out = 0
    for m in masks:
        out |= m
    return out


def exclusion_filter(index: LocalIndex, features: list[int] | None = None):
    """Features one by one; a missing one removes all guests that hold it; what is left is tested alone."""
    own, trie = Trie(), Trie()
    for f, c in index.mined.items():
        if features is None or f in features:
            own.add(encode(g := from_code(c), order(g, index.rare)), f)
    for g, s in index.sequences().items():
        trie.add(s, g)
    own, trie = own.flat(), trie.flat()
    bits = Bits(trie.names)
    masks = [bits.of(index.lists.get(f, ())) for f in own.names]

    def run(host: Host):
        there = alone(own, host)
        missing = set(range(len(masks))).difference(there)
        left = bits.every & ~union(masks[i] for i in missing)
        found = alone(trie, host, left)
        return {trie.names[at] for at in found}, left.bit_count(), sum((masks[i] & left).bit_count() for i in there)

    return run


#: Vertices up to which common parts are sought from the largest down, among the graphs that have no group yet.
MAX_WHOLE = 12


def parts_up(graphs: dict[int, Host]) -> list[dict[str, set]]:
    """Codes of common parts with their graphs, by size, the largest last.  Parts grow from parts that two graphs share, for a
    part of a shared part is shared."""
    levels: list[dict[str, set]] = []
    alive = {g: {(v,) for v in range(len(h.labels))} for g, h in graphs.items()}
    while True:
        level: dict[str, set] = {}
        fresh: dict[int, dict] = {}
        for g, h in graphs.items():
            grown = {tuple(sorted((*s, v))) for s in alive[g] for u in s for v in h.adjacent[u] if v not in s}
            fresh[g] = {s: induced_code(h, s) for s in grown}
            for c in fresh[g].values():
                level.setdefault(c, set()).add(g)
        level = {c: own for c, own in level.items() if len(own) >= 2}
        if not level:
            return levels
        levels.append(level)
        alive = {g: {s for s, c in held.items() if c in level} for g, held in fresh.items()}


def parts_down(graphs: dict[int, Host], left: set):
    """The same from the largest size on, each size among the graphs that are in ``left`` when it is reached: a large
    part costs a graph few vertex sets, and most graphs are gone before sets are many.  Tasks find the parts of many graphs."""
    spark = SparkSession.getActiveSession() if len(graphs) >= 1000 else None
    for size in range(max((len(h.labels) for h in graphs.values()), default=1), 1, -1):
        rows = [(g, graphs[g]) for g in sorted(left)]
        if spark is not None and len(rows) >= 1000:
            yield _parts_in_tasks(spark, rows, size)
            continue
        owners: dict = {}
        for g, h in rows:
            for s in sets_of(h, size):
                owners.setdefault(induced_form(h, s), {})[g] = s
        level: dict[str, set] = {}
        for own in owners.values():
            if len(own) >= 2:
                g, s = next(iter(own.items()))
                level[induced_code(graphs[g], s)] = set(own)
        del owners
        yield level


def sets_of(host: Host, size: int) -> set[tuple]:
    """The connected vertex sets of ``size``, from the components down."""
    whole, held = components(host), set()
    for n in range(max(map(len, whole), default=0), size - 1, -1):
        held = {c for c in whole if len(c) == n} | {s for t in held for s in without_one(host, t)}
    return held


def _parts_in_tasks(spark: SparkSession, rows: list[tuple[int, Host]], size: int) -> dict[str, set]:
    """Codes of the parts of ``size`` that two graphs share, with their graphs.  The first task that meets a part sends it with its
    form; codes are made once for each form."""
    sent = pa.table({"graph_id": pa.array([g for g, _ in rows], pa.int64()), "host": pa.array([marshal.dumps((h.labels, h.adjacent, h.directed)) for _, h in rows], pa.binary())})

    def forms_(batches):
        for batch in batches:
            out: dict = {}
            for g, host in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                h = Host.of(*marshal.loads(host))
                for f in {induced_form(h, s) for s in sets_of(h, size)}:
                    out.setdefault((f, h.directed), []).append(g)
            flat = [(repr(f), g) for f, own in out.items() for g in own]
            yield pa.RecordBatch.from_arrays([pa.array([f for f, _ in flat], pa.string()), pa.array([g for _, g in flat], pa.int64())], names=["form", "graph_id"])

    def codes(batches):
        for batch in batches:
            made = []
            for (labels, edges), directed in map(ast.literal_eval, batch.column(0).to_pylist()):
                made.append(canonical(labels, edges, directed))
            yield pa.RecordBatch.from_arrays([pa.array(made, pa.string()), batch.column(1)], names=["code", "own"])

    parts = spark.sparkContext.defaultParallelism * 4
    found = spark.createDataFrame(sent, "graph_id long, host binary").repartition(parts).mapInArrow(forms_, "form string, graph_id long")
    shared = found.groupBy("form").agg(F.collect_list("graph_id").alias("own")).where("size(own) >= 2")
    got = shared.mapInArrow(codes, "code string, own array<bigint>").toArrow()
    return {c: set(own) for c, own in zip(got["code"].to_pylist(), got["own"].to_pylist())}


def forest(graphs: dict[int, Host], rare) -> list[tuple[Trie, set[int]]]:
    """Tries of graphs grouped by common induced parts of any size, the largest part first (vertices, then uncovered graphs,
    then code)."""
    left, out = set(graphs), []
    small = max((len(h.labels) for h in graphs.values()), default=0) <= MAX_WHOLE
    for level in parts_down(graphs, left) if small else reversed(parts_up(graphs)):
        heap = [(-len(own & left), c) for c, own in level.items()]  # counts only fall, so a fresh count that holds is the best
        heapq.heapify(heap)
        while heap:
            n, code = heapq.heappop(heap)
            members = level[code] & left
            if len(members) < 2:
                continue
            if len(members) != -n:
                heapq.heappush(heap, (-len(members), code))
                continue
            part = from_code(code)
            prefix, trie = encode(part, order(part, rare)), Trie()
            for g in sorted(members):
                trie.add(with_prefix(prefix, graphs[g], rare), g)
            out.append((trie, members))
            left -= members
    for g in sorted(left):
        trie = Trie()
        trie.add(encode(graphs[g], order(graphs[g], rare)), g)
        out.append((trie, {g}))
    return out


def group_tests(groups: list[tuple[Trie, set[int]]]):
    """``run(host, wanted)``: members of the groups found in the host, with the wanted ones as a number of ``Bits``, ``None`` for
    all; and the bits.  Groups without wanted members are left out; one whose first label the host lacks costs one step, as
    its search would."""
    tries = [trie.flat() for trie, _ in groups]
    bits = Bits(g for t in tries for g in t.names)
    first = [t.plan[0][0] for t in tries]  # every trie has a root entry
    first = [next(iter(by_label)) if len(t.plan[0]) == 1 and sum(map(len, by_label.values())) == 1 else None for t, (_, _, by_label) in zip(tries, first)]
    plan = [(label, [tries[i] for i in own]) for label, own in by_first_label([i for i, a in enumerate(first) if a is not None], lambda i: (first[i],))]
    rest = [t for t, a in zip(tries, first) if a is None]
    size = [len(t.names) for t in tries]
    owner = np.repeat(np.arange(len(tries)), size)
    start = (np.cumsum(size, dtype=np.int64) - size).tolist() if size else []

    def run(host: Host, wanted: int | None = None) -> set[int]:
        found: set[int] = set()
        if wanted is None:
            for label, each in plan:
                if label not in host.by_label:
                    host.steps += len(each)
                    continue
                for t in each:
                    search_trie(t, host, (), None, found)
            for t in rest:
                search_trie(t, host, (), None, found)
            return found
        places, open_ = bits.places(wanted), {}
        for at, i in zip(places, owner[places].tolist()):
            open_[i] = open_.get(i, 0) | 1 << at - start[i]
        for i, mask in open_.items():
            if first[i] is not None and first[i] not in host.by_label:
                host.steps += 1
                continue
            with Sweep(tries[i], host, mask) as sweep:
                sweep.run(())
                found.update(sweep.found)
        return found

    return run, bits


def feature_masks(bits: Bits, features: dict[int, str], lists: dict[int, set]) -> dict[int, int]:
    """The guests that hold each feature."""
    return {f: bits.of(lists.get(f, ())) for f in features}


def split_forest(index: LocalIndex):
    """Tries of all mined features, then tries of the guests that no missing feature rules out."""
    features, _ = group_tests(forest({f: from_code(c) for f, c in index.mined.items()}, index.rare))
    guests, bits = group_tests(forest(guest_hosts(index), index.rare))
    masks = feature_masks(bits, index.mined, index.lists)

    def run(host: Host):
        there, gone = features(host), 0
        for f, mask in masks.items():
            if f not in there:
                gone |= mask
        left = bits.every & ~gone
        return guests(host, left), left.bit_count(), sum((masks[f] & left).bit_count() for f in there)

    return run


def group_test(index: LocalIndex):
    """Every group's trie alone, prefix shared inside the group."""
    groups = []
    for f in sorted(index.groups):
        trie = Trie()
        for g, (_, s) in sorted(index.groups[f].items()):
            trie.add(s, g)
        groups.append((trie, set(index.groups[f])))
    n = sum(len(m) for _, m in groups)
    run, _ = group_tests(groups)
    return lambda host: (run(host), n, 0)


def resume(trie: Trie | Flat, host: Host, first: tuple, stream, open_: set | int) -> list[int]:
    """Members found below the prefix mappings ``first`` and then those of ``stream``, until none is open."""
    with Sweep(trie, host, open_) as sweep:
        mapping, live = first, sweep.live
        while mapping is not None and live[0]:
            sweep.run(mapping)
            mapping = next(stream, None) if live[0] else None
        return sweep.found


def two_phase(index: LocalIndex, witness: bool = True):
    """All prefixes to their first mapping; then the suffixes of what is left, going on from that mapping."""
    tries = {}
    for f in sorted(index.groups):
        trie = Trie()
        for g, (n, s) in sorted(index.groups[f].items()):
            trie.add(s[n:], g)
        tries[f] = trie.flat()
    bits, solo, groups, start = Bits(g for t in tries.values() for g in t.names), [], [], 0
    for f, trie in tries.items():
        prefix, members = index.prefix(f), index.groups[f].keys()
        item = (bits.of(index.lists.get(f, set()) - members) if witness else 0, prefix, trie, start, (1 << len(members)) - 1)
        (groups if prefix else solo).append(item)
        start += len(members)
    plan = []
    for label, each in by_first_label(groups, lambda x: x[1][0]):
        plan.append((label, len(each), union(x[0] for x in each), each))

    def run(host: Host):
        jobs, gone = [((), iter(()), *x[2:]) for x in solo], 0  # the empty prefix has the empty mapping alone
        for label, n, all_, each in plan:
            if label not in host.by_label:
                host.steps += n
                gone |= all_
                continue
            for witnesses, prefix, trie, at, every in each:
                stream = mappings(prefix, host)
                first = next(stream, None)
                if first is not None:
                    jobs.append((first, stream, trie, at, every))
                else:
                    gone |= witnesses
        found, candidates = set(), 0
        for first, stream, trie, at, every in jobs:
            if open_ := every & ~(gone >> at):
                candidates += open_.bit_count()
                found.update(resume(trie, host, first, stream, open_))
        return found, candidates, 0

    return run


def layered(index: LocalIndex, multi_level: bool = True, suffix_sharing: bool = True):
    """Depth-first over one trie for all groups; a failed node leaves out its subtree."""
    root = layered_trie(index, guest_hosts(index), multi_level, suffix_sharing)[0].flat()

    def run(host: Host):
        found: set[int] = set()
        search_trie(root, host, (), None, found)
        return found, None, 0  # a trie for all groups has no candidates between two phases

    return run


MAKERS = {
    "naive": naive,
    "exclusion_filter": exclusion_filter,
    "split_forest": split_forest,
    "group_test": group_test,
    "two_phase": two_phase,
    "two_phase_no_witness": lambda i: two_phase(i, False),
    "layered": layered,
    "layered_no_suffix": lambda i: layered(i, True, False),
    "layered_single_level": lambda i: layered(i, False, True),
    "layered_plain": lambda i: layered(i, False, False),
}


def run_fused(local: LocalIndex, hosts: DataFrame, maker, summed: bool = False) -> DataFrame:
    """One row per host: answers and measures.  ``hosts``: packed graphs.  The method's tries are made here, once."""
    return run_made(maker(local), hosts, summed)


#: Forms whose graph ids are sent to the tasks; with more of them every host is searched for itself.
MAX_FORMS = 1_000_000
_FORMS: weakref.WeakKeyDictionary = weakref.WeakKeyDictionary()


def forms(hosts: DataFrame) -> tuple[DataFrame, DataFrame] | None:
    """One host for each form, and ``(member, query_id)`` that names every host's; none where sharing would not halve the
    searches.  Equal forms are equal labels and neighbours, so they have the same answers and steps."""
    if "form" not in hosts.columns:
        return None
    if hosts not in _FORMS:
        first = stored(hosts.groupBy("form").agg(F.min("graph_id").alias("query_id"), F.count("*").alias("n")))
        n, total = first.agg(F.count("*"), F.sum("n")).first()
        if not n or n > MAX_FORMS or 2 * n > total:
            _FORMS[hosts] = None
        else:
            ids = F.broadcast(first.select(F.col("query_id").alias("graph_id")))
            own = stored(hosts.join(ids, "graph_id", "left_semi").drop("form"))
            spread = own.repartition(hosts.sparkSession.sparkContext.defaultParallelism * 8, "graph_id")
            _FORMS[hosts] = spread, stored(hosts.select("graph_id", "form").join(first.select("form", "query_id"), "form").select(F.col("graph_id").alias("member"), "query_id"))
    return _FORMS[hosts]


def share_forms(hosts: DataFrame, change) -> DataFrame:
    """``change(hosts)``, for a change by which equal hosts stay equal, with the forms of ``hosts``."""
    shared, out = forms(hosts), change(hosts)
    _FORMS[out] = None if shared is None else (change(shared[0]), shared[1])
    return out


def one_each(hosts: DataFrame) -> DataFrame:
    """The host of the smallest id of each form; every host where forms do not help."""
    shared = forms(hosts)
    return hosts if shared is None else shared[0]


def dealt(hosts: DataFrame) -> DataFrame:
    """``hosts`` in as many parts as a search can use; a small stored table is read in one."""
    least = hosts.sparkSession.sparkContext.defaultParallelism
    return hosts.repartition(least * 4, "graph_id") if "form" in hosts.columns and hosts.rdd.getNumPartitions() < least else hosts


def counted(hosts: DataFrame) -> DataFrame:
    """``(graph_id, labels, nbrs, n)``: one host for each form and how many have it; every host once where forms do not help."""
    shared = forms(hosts)
    if shared is None:
        return dealt(hosts).select("graph_id", "labels", "nbrs", F.lit(1).cast("long").alias("n"))
    return shared[0].join(shared[1].groupBy(F.col("query_id").alias("graph_id")).agg(F.count("*").alias("n")), "graph_id").select("graph_id", "labels", "nbrs", "n")


def by_form(hosts: DataFrame, search_) -> DataFrame:
    """The rows of ``search_`` (hosts to rows with ``query_id``) for every host, each form searched once."""
    shared = forms(hosts)
    if shared is None:
        return search_(dealt(hosts))
    found = search_(shared[0])
    return shared[1].join(found, "query_id").select(F.col("member").alias("query_id"), *(c for c in found.columns if c != "query_id"))


def run_made(method, hosts: DataFrame, summed: bool = False) -> DataFrame:
    """Answers and measures of every host.  Hosts of one form share a search, and each has its measures.  ``summed``: for the sums
    of ``measures``, a row for each search, which counts for ``n`` hosts."""
    if summed:
        shared = forms(hosts)
        if shared is not None:
            return _run_made(method, shared[0]).join(shared[1].groupBy("query_id").agg(F.count("*").alias("n")), "query_id")
        return _run_made(method, dealt(hosts)).withColumn("n", F.lit(1).cast("long"))
    return by_form(hosts, lambda each: _run_made(method, each))


def _run_made(method, hosts: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            out = []
            for q, labels, adjacent in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), adjacency(batch.column(2))):
                host, began = Host.of(labels, adjacent), time.perf_counter_ns()
                answers, candidates, retests = method(host)
                out.append((q, sorted(answers), candidates, host.steps, time.perf_counter_ns() - began, retests))
            cols = list(zip(*out)) if out else [[]] * 6
            kinds = [pa.int64(), pa.list_(pa.int64()), *[pa.int64()] * 4]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(cols, kinds)], names=RESULT.fieldNames())

    return hosts.select("graph_id", "labels", "nbrs").mapInArrow(run, RESULT)


def run(index: Index, hosts: DataFrame, method: str = "two_phase", summed: bool = False) -> DataFrame:
    """Answers and measures of every host by ``method``; ``summed`` as in ``run_made``."""
    return run_fused(index.local(), hosts, MAKERS[method], summed)


def search(index: Index, hosts: DataFrame, method: str = "two_phase", plan: str = "auto") -> DataFrame:
    """``(query_id, graph_id)``.  ``auto`` takes the fused plan while the index is within its bound."""
    if plan == "staged" or (plan == "auto" and method in ("two_phase", "layered") and index.sequences.count() > MAX_LOCAL):
        return staged(index, hosts, method == "layered")
    return by_form(hosts, lambda each: _run_made(MAKERS[method](index.local()), each).where("size(answers) > 0").select("query_id", "answers")).select("query_id", F.explode("answers").alias("graph_id"))


JOB = T.StructType([T.StructField("bin", T.IntegerType()), T.StructField("query_id", T.LongType()), T.StructField("host", T.BinaryType()), T.StructField("reached", T.ArrayType(T.LongType())), T.StructField("grp", T.ArrayType(T.IntegerType())), T.StructField("mapping", T.ArrayType(T.ArrayType(T.IntegerType())))])


def _bins(sizes: dict[int, int], block: int) -> tuple[dict[int, tuple[int, int]], int]:
    """Groups of guests dealt to bins of about ``block`` guests: each group's first bin and its number of bins, and how many
    bins there are.  Small groups share a bin, a group of more than ``block`` guests has bins of its own."""
    at, bin_, held = {}, 0, 0
    for g, n in sorted(sizes.items()):
        if n > block or held + n > block:
            bin_, held = bin_ + (held > 0), 0
        parts = -(-n // block)
        at[g] = (bin_, parts)
        if parts > 1:
            bin_ += parts
        else:
            held += n
    return at, bin_ + (held > 0)


def _heads(index: Index, layered_: bool) -> dict[str, tuple]:
    """What the first phase looks for: each cover feature's sequence, and the first entry of groups without a feature.  One
    row per feature and label comes to the driver."""
    if layered_:
        starts = feature_sequences(index.codes, index.rare)
        return {f"f{f}": starts[f] for f in index.codes}
    return {f"f{f}": encode(g := from_code(c), order(g, index.rare, index.how)) for f, c in index.codes.items()}


def staged(index: Index, hosts: DataFrame, layered_: bool = False, block: int = 1000, jobs_each: int = 20_000) -> DataFrame:
    """``_staged`` for every host, each form searched once."""
    return by_form(hosts, lambda each: _staged(index, each, layered_, block, jobs_each))


def _staged(index: Index, hosts: DataFrame, layered_: bool, block: int, jobs_each: int) -> DataFrame:
    """Two-phase search with guests left distributed.

    First every host probes, in its own row, one trie of all cover features (``layered_``: their sequences start with common
    sub-features, so groups share work).  Guests are dealt by group to bins of ``block``, in which small groups lie together.
    A host sends one row to each bin that has a group whose feature it holds: itself in a few bytes, the features it holds,
    and the first mapping of each of these groups; missed features send nothing.  Rows and guests meet by bin and salt, guests
    before hosts in sorted order, so a task holds the tries of one bin and streams any number of hosts through them.  A guest
    that holds a feature which the host does not (its witness) is closed; the others are searched from the carried mapping
    on.  Guests without a feature are grouped by the label of their first vertex."""
    heads = _heads(index, layered_)
    solo_labels = index.sequences.where("feature_id < 0").select(F.expr("seq[0].label").alias("label")).distinct()
    labels = sorted(r["label"] for r in solo_labels.collect())  # bounded by the labels of guests
    trie, by_number = Trie(), dict(enumerate([*heads, *(f"s{x}" for x in labels)]))
    named = {**heads, **{f"s{x}": ((x, -1, 0, ()),) for x in labels}}
    sequences = {i: named[name] for i, name in by_number.items()}
    for i, seq in sequences.items():
        trie.add(seq, i)
    trie = trie.flat()
    features = {i: int(name[1:]) for i, name in by_number.items() if name[0] == "f"}
    spark = hosts.sparkSession
    numbers = spark.createDataFrame([(name, i) for i, name in by_number.items()], "name string, grp int")
    name = F.when(F.col("feature_id") >= 0, F.concat(F.lit("f"), F.col("feature_id").cast("string"))).otherwise(F.concat(F.lit("s"), F.expr("seq[0].label")))
    guests = index.sequences.withColumn("name", name).join(F.broadcast(numbers), "name").select("grp", "graph_id", "seq")
    at, n_bins = _bins({r["grp"]: r["n"] for r in guests.groupBy("grp").agg(F.count("*").alias("n")).collect()}, block)  # a row for each feature or label

    def first(batches):
        for batch in batches:
            out = []
            for q, labels_, adjacent in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), adjacency(batch.column(2))):
                host, found, to = Host.of(labels_, adjacent), {}, {}
                with Sweep(trie, host, None, found) as sweep:
                    sweep.run(())
                for i, m in sorted(found.items()):
                    start, parts = at.get(i, (0, 0))
                    for b in range(start, start + parts):
                        to.setdefault(b, []).append((i, list(m)))
                if to:
                    reached, sent = sorted(features[i] for i in found if i in features), marshal.dumps((labels_, adjacent))
                    out += [(b, q, sent, reached, [i for i, _ in own], [m for _, m in own]) for b, own in to.items()]
            cols = list(zip(*out)) if out else [[]] * 6
            kinds = (pa.int32(), pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.list_(pa.int32())))
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(cols, kinds)], names=JOB.fieldNames())

    jobs = cut(hosts.select("graph_id", "labels", "nbrs").mapInArrow(first, JOB))
    held = index.occurrences.where(F.col("feature_id").isin(list(index.codes))) if len(index.codes) < 1000 else index.occurrences.join(index.cover.select("feature_id").distinct(), "feature_id", "left_semi")
    needs = held.groupBy("graph_id").agg(F.collect_set("feature_id").alias("needs"))
    where = spark.createDataFrame([(g, b, n) for g, (b, n) in at.items()], "grp int, start int, parts int")
    blocks = guests.join(needs, "graph_id", "left").join(F.broadcast(where), "grp").withColumn("bin", (F.col("start") + F.pmod(F.xxhash64("graph_id"), F.col("parts"))).cast("int"))
    least = spark.sparkContext.defaultParallelism
    salts = cut(jobs.groupBy("bin").agg(F.count("*").alias("n")).select("bin", F.greatest(F.ceil(F.col("n") / jobs_each), F.least(F.lit(least), F.ceil(F.col("n") / 500))).cast("int").alias("salts")))
    blocks = blocks.join(salts, "bin").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)))
    sent = jobs.join(F.broadcast(salts) if n_bins < 100_000 else salts, "bin").withColumn("salt", F.pmod(F.xxhash64("query_id"), F.col("salts")).cast("int"))
    null = lambda of, kind: F.lit(None).cast(kind).alias(of)
    kinds = {f.name: f.dataType for f in JOB.fields}
    both = blocks.select("bin", "salt", F.lit(0).alias("kind"), F.col("graph_id").alias("id"), F.array("grp").alias("grp"), F.col("needs").alias("others"), "seq", null("mapping", kinds["mapping"]), null("host", "binary")).unionByName(
        sent.select("bin", "salt", F.lit(1).alias("kind"), F.col("query_id").alias("id"), "grp", F.col("reached").alias("others"), null("seq", dict(index.sequences.dtypes)["seq"]), "mapping", "host")
    )
    ordered = both.repartition("bin", "salt").sortWithinPartitions("bin", "salt", "kind", "id")
    answer = T.StructType([T.StructField("query_id", T.LongType()), T.StructField("graph_id", T.LongType())])
    rare, directed = index.rare, index.directed

    def second(batches):
        here, members, trees = None, {}, {}
        for batch in batches:
            query, found = [], []
            for bin_, salt, kind, i, grp, others, seq, mapping, sent_ in zip(*(batch.column(c).to_pylist() for c in range(9))):
                if (bin_, salt) != here:
                    here, members, trees = (bin_, salt), {}, {}
                if kind == 0:
                    members.setdefault(grp[0], []).append((i, from_rows(seq), sum(1 << f for f in set(others or ()))))
                    continue
                lacks, (labels_, adjacent) = ~sum(1 << f for f in others), marshal.loads(sent_)
                host = Host.of(labels_, adjacent)
                for g, m in zip(grp, mapping):
                    open_ = {x for x, _, need in members.get(g, ()) if not need & lacks}
                    if open_:
                        if g not in trees:
                            trees[g] = suffix_trie(sequences[g], members[g], rare, layered_, directed)
                        stream = resumed(sequences[g], host, tuple(m))
                        got = resume(trees[g], host, next(stream), stream, open_)
                        query += [i] * len(got)
                        found += got
            yield pa.RecordBatch.from_arrays([pa.array(query, pa.int64()), pa.array(found, pa.int64())], names=["query_id", "graph_id"])

    return ordered.mapInArrow(second, answer)


def suffix_trie(prefix: tuple, members: list[tuple], rare, share: bool, directed: bool = False) -> Trie:
    """Trie of what follows the prefix in ``members`` ``(graph, sequence, ...)``; ``share``: entries are chosen so that
    suffixes share them."""
    tree, graphs = Trie(), {g: decode(s, directed) for g, s, *_ in members}
    images = {g: min(mappings(prefix, h, (), True)) for g, h in graphs.items()}
    if share and len(prefix) > 1:
        made = share_suffixes(prefix, {g: (h, list(images[g])) for g, h in graphs.items()}, rare)
    else:
        made = {g: encode(h, order(h, rare, "rare", images[g])) for g, h in graphs.items()}
    for g in sorted(made):
        tree.add(made[g][len(prefix) :], g)
    return tree


def query_log_features(log: DataFrame, index: Index, k: int = 16) -> list[int]:
    """Features that rule out most ``(log host, guest)`` pairs not ruled out yet, at most ``k``.  Every log row is searched
    once, equal hosts together; hosts that hold the same features share a row, and each pick is one aggregation over these
    rows.  Inside a batch rows that miss the same picks have the same guests left, and are counted together."""
    local = index.local()
    own, names = Trie(), sorted(local.mined)
    for f in names:
        own.add(encode(g := from_code(local.mined[f]), order(g, index.rare)), f)
    at, own = {f: i for i, f in enumerate(names)}, own.flat()
    guests = {g: i for i, g in enumerate(sorted(set().union(*local.lists.values())))} if local.lists else {}
    holds = np.zeros((len(names), len(guests)), bool)
    for f in names:
        holds[at[f], [guests[g] for g in local.lists.get(f, ())]] = True

    def reached(batches):
        for batch in batches:
            rows = []
            for labels, adjacent in zip(batch.column(1).to_pylist(), adjacency(batch.column(2))):
                there: set[int] = set()
                search_trie(own, Host.of(labels, adjacent), (), None, there)
                rows.append(sorted(there))
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.list_(pa.int64())), batch.column(3)], names=["held", "n"])

    rows = cut(counted(log).mapInArrow(reached, "held array<bigint>, n long").groupBy("held").agg(F.sum("n").alias("n")))
    picks: list[int] = []

    def scores(batches):
        for batch in batches:
            held, n = batch.column(0), batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64)
            missed = np.ones((len(n), len(names)), bool)
            row = np.repeat(np.arange(len(n)), held.value_lengths().to_numpy(zero_copy_only=False))
            missed[row, [at[f] for f in held.flatten().to_pylist()]] = False
            key, group = np.unique(missed[:, [at[f] for f in picks]], axis=0, return_inverse=True)
            count = np.zeros((len(key), len(names)), np.int64)
            np.add.at(count, group.reshape(-1), missed * n[:, None])
            total = np.zeros(len(names), np.int64)
            for missing, hosts_ in zip(key, count):
                gone = holds[[at[f] for f, m in zip(picks, missing) if m]].any(axis=0)
                total += hosts_ * holds[:, ~gone].sum(axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(total, pa.int64())], names=["feature_id", "score"])

    while len(picks) < k:
        best = rows.mapInArrow(scores, "feature_id long, score long").groupBy("feature_id").agg(F.sum("score").alias("score")).where("score > 0").orderBy(F.desc("score"), "feature_id").first()
        if best is None:
            break
        picks.append(best["feature_id"])
    return picks
