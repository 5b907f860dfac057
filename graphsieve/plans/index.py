"""Indexes: features, cover, sequences, tries; and their tables."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.functions.canon import connected_subsets, from_code, induced_code
from graphsieve.functions.kernel import Host, Trie, mappings
from graphsieve.functions.sequence import Rarity, decode, encode, entry_of, order, with_prefix
from graphsieve.model import Graphs
from graphsieve.operators import cover as covers
from graphsieve.plans.lineage import cut

ENTRY = T.StructType([T.StructField("label", T.StringType()), T.StructField("parent", T.IntegerType()), T.StructField("code", T.IntegerType()), T.StructField("back", T.ArrayType(T.StructType([T.StructField("at", T.IntegerType()), T.StructField("code", T.IntegerType())])))])
SEQUENCE = T.StructType([T.StructField("feature_id", T.LongType()), T.StructField("graph_id", T.LongType()), T.StructField("prefix", T.IntegerType()), T.StructField("seq", T.ArrayType(ENTRY))])
#: An index is sent whole to the tasks up to this many sequences; beyond it searches run staged.
MAX_LOCAL = 200_000


def to_rows(sequence: tuple) -> list:
    return [{"label": a, "parent": p, "code": c, "back": [{"at": b, "code": k} for b, k in back]} for a, p, c, back in sequence]


def from_rows(rows) -> tuple:
    return tuple((r["label"], r["parent"], r["code"], tuple((b["at"], b["code"]) for b in r["back"])) for r in rows)


def label_frequency(graphs: Graphs) -> DataFrame:
    """``(label, n_graphs)``."""
    return graphs.vertices.select("graph_id", "label").distinct().groupBy("label").agg(F.count("*").alias("n_graphs"))


def edge_label_frequency(graphs: Graphs) -> DataFrame:
    """``(la, lb, n_graphs)`` of unordered label pairs of edges."""
    v = graphs.vertices
    e = graphs.edges.join(v.select("graph_id", F.col("vid").alias("src"), F.col("label").alias("x")), ["graph_id", "src"]).join(v.select("graph_id", F.col("vid").alias("dst"), F.col("label").alias("y")), ["graph_id", "dst"])
    return e.select("graph_id", F.least("x", "y").alias("la"), F.greatest("x", "y").alias("lb")).distinct().groupBy("la", "lb").agg(F.count("*").alias("n_graphs"))


def label_pairs(graphs: Graphs) -> DataFrame:
    """``(graph_id, pair)``: the distinct label pairs of a graph's edges."""
    v = graphs.vertices
    e = graphs.edges.join(v.select("graph_id", F.col("vid").alias("src"), F.col("label").alias("x")), ["graph_id", "src"]).join(v.select("graph_id", F.col("vid").alias("dst"), F.col("label").alias("y")), ["graph_id", "dst"])
    return e.select("graph_id", F.concat_ws("|", F.least("x", "y"), F.greatest("x", "y")).alias("pair")).distinct()


def rarity(graphs: Graphs, max_labels: int = 100_000) -> Rarity:
    """Label statistics of the guests, read by the driver: one row per label and label pair, the ``max_labels`` rarest.
    Those beyond count as more frequent than all read ones, which is what they are."""
    labels = {r["label"]: r["n_graphs"] for r in label_frequency(graphs).orderBy("n_graphs", "label").limit(max_labels).collect()}
    pairs = {(r["la"], r["lb"]): r["n_graphs"] for r in edge_label_frequency(graphs).orderBy("n_graphs", "la", "lb").limit(max_labels).collect()}
    return Rarity(labels, pairs)


def encode_guests(packed: DataFrame, cover: DataFrame, codes: dict[int, str], rare: Rarity, how: str = "rare") -> DataFrame:
    """``(feature_id, graph_id, prefix, seq)``: every guest's sequence, starting with its feature's (solo groups: none)."""
    prefixes = {f: encode(g := from_code(c), order(g, rare, how)) for f, c in codes.items()}

    def run(batches):
        for batch in batches:
            out = []
            for g, labels, nbrs, f in zip(*(batch.column(i).to_pylist() for i in range(4))):
                host = Host(labels, nbrs)
                prefix = prefixes.get(f, ())
                seq = with_prefix(prefix, host, rare, how) if prefix else encode(host, order(host, rare, how))
                out.append({"feature_id": f, "graph_id": g, "prefix": len(prefix), "seq": to_rows(seq)})
            yield pa.RecordBatch.from_pylist(out, schema=_arrow(SEQUENCE)) if out else pa.RecordBatch.from_pylist([], schema=_arrow(SEQUENCE))

    return packed.join(cover.select("graph_id", "feature_id"), "graph_id").select("graph_id", "labels", "nbrs", "feature_id").mapInArrow(run, SEQUENCE)


def _arrow(schema):
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def _sequences(column: pa.ChunkedArray):
    """The sequences of an Arrow column of ``seq``, without a row object for each entry."""
    for chunk in column.chunks:
        flat = chunk.flatten()
        label, parent, code, back = (flat.field(c) for c in ("label", "parent", "code", "back"))
        pairs = back.flatten()
        at, codes, counts = pairs.field("at").to_pylist(), pairs.field("code").to_pylist(), back.value_lengths().to_pylist()
        entries, lo = [], 0
        for a, p, c, n in zip(label.to_pylist(), parent.to_pylist(), code.to_pylist(), counts):
            entries.append((a, p, c, tuple(zip(at[lo : lo + n], codes[lo : lo + n]))))
            lo += n
        lo = 0
        for n in chunk.value_lengths().to_pylist():
            yield entries[lo : lo + n]
            lo += n


@dataclass
class Index:
    """Shared-prefix index; ``local`` holds what a search sends to its tasks."""

    features: DataFrame  # feature_id, code, size, edges, support
    occurrences: DataFrame  # feature_id, graph_id
    cover: DataFrame
    sequences: DataFrame
    rare: Rarity
    codes: dict[int, str] = field(default_factory=dict)  # of the features in the cover
    mined: dict[int, str] = field(default_factory=dict)  # of all mined features, for the filter baselines
    how: str = "rare"  # the order of sequences
    directed: bool = False

    def local(self) -> "LocalIndex":
        rows = self.sequences.select("feature_id", "graph_id", "prefix", "seq").limit(MAX_LOCAL + 1).toArrow()
        if rows.num_rows > MAX_LOCAL:
            raise ValueError("index too large for the fused plan; use the staged one")
        holds = self.occurrences.select("feature_id", "graph_id").limit(20 * MAX_LOCAL + 1).toArrow()  # two numbers each, no row objects
        if holds.num_rows > 20 * MAX_LOCAL:
            raise ValueError("occurrence lists too large for the fused plan; use the staged one")
        f, g = (holds[c].to_numpy() for c in ("feature_id", "graph_id"))
        by = np.argsort(f, kind="stable")
        names, at = np.unique(f[by], return_index=True)
        ids = rows["graph_id"].to_pylist()
        one = {i: i for i in ids}  # lists share the guests' numbers
        lists = {x: {one.get(i, i) for i in own.tolist()} for x, own in zip(names.tolist(), np.split(g[by], at[1:]))}
        groups: dict[int, dict] = {}
        entries: dict = {}
        for f, g, n, seq in zip(rows["feature_id"].to_pylist(), ids, rows["prefix"].to_pylist(), _sequences(rows["seq"])):
            groups.setdefault(f, {})[g] = (n, tuple([entries.setdefault(e, e) for e in seq]))  # equal entries are one object
        return LocalIndex(groups, lists, self.rare, self.codes, self.mined, self.directed)


def number_features(features: DataFrame, occurrences: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Stable ids of features by code order."""
    from pyspark.sql import Window as W

    ids = features.withColumn("feature_id", F.row_number().over(W.orderBy("code")).cast("long"))  # one row per feature: few, by their minimum support
    ids = cut(ids)
    return ids, cut(occurrences.join(ids.select("code", "feature_id"), "code").select("feature_id", "graph_id"))


def build(guests: Graphs, features: DataFrame, occurrences: DataFrame, cost_model: str = "vertices", rule: str = "average", how: str = "rare") -> Index:
    """Cover the guests by features and encode them; ``features`` and ``occurrences`` as ``number_features`` returns them."""
    costs = covers.cost(features, cost_model)
    chosen = covers.greedy(occurrences, costs, rule=rule)
    packed = guests.packed()
    cover = cut(covers.solo(chosen, packed))
    mined = {r["feature_id"]: r["code"] for r in features.select("feature_id", "code").collect()}  # bounded by the miner's max_codes
    used = {r["feature_id"] for r in cover.where("feature_id >= 0").select("feature_id").distinct().collect()}
    codes = {f: c for f, c in mined.items() if f in used}
    rare = rarity(guests)
    return Index(features, occurrences, cover, cut(encode_guests(packed, cover, codes, rare, how)), rare, codes, mined, how, guests.spec.directed)


def trie_nodes(sequences: DataFrame) -> DataFrame:
    """``(group_id, node_id, parent_node, depth, label, parent_pos, ends)``: one row per distinct sequence prefix of a group."""
    text = lambda e: F.concat_ws("/", e.label, e.parent.cast("string"), e.code.cast("string"), F.array_join(F.transform(e.back, lambda b: F.concat_ws("+", b.at.cast("string"), b.code.cast("string"))), ","))
    rows = sequences.select(F.col("feature_id").alias("group_id"), "graph_id", "seq", F.transform("seq", text).alias("t"))
    rows = rows.select("group_id", "graph_id", F.size("seq").alias("n"), "t", F.posexplode("seq").alias("p", "e"))
    path = lambda k: F.array_join(F.slice("t", F.lit(1), k), ";")
    rows = rows.withColumn("node_id", F.xxhash64("group_id", path(F.col("p") + 1))).withColumn("parent_node", F.when(F.col("p") > 0, F.xxhash64("group_id", path(F.col("p")))).otherwise(F.lit(0)))
    return rows.groupBy("group_id", "node_id", "parent_node", (F.col("p") + 1).alias("depth"), F.col("e.label").alias("label"), F.col("e.parent").alias("parent_pos")).agg(F.sum(F.when(F.col("n") == F.col("p") + 1, 1).otherwise(0)).alias("ends"))


def trie_paths(nodes: DataFrame) -> DataFrame:
    """Adds to ``trie_nodes`` the labels from the root down: parents are joined level by level, as many times as the longest
    guest has entries."""
    deepest = nodes.agg(F.max("depth")).first()[0] or 0
    out = level = nodes.where("depth = 1").withColumn("path", F.col("label"))
    for depth in range(2, deepest + 1):
        above = level.select("group_id", F.col("node_id").alias("parent_node"), F.col("path").alias("above"))
        level = nodes.where(F.col("depth") == depth).join(above, ["group_id", "parent_node"]).withColumn("path", F.concat_ws("/", "above", "label")).drop("above")
        out = out.unionByName(level)
    return out


@dataclass
class LocalIndex:
    groups: dict[int, dict]  # feature -> guest -> (prefix length, sequence)
    lists: dict[int, set]
    rare: Rarity
    codes: dict[int, str]
    mined: dict[int, str]
    directed: bool = False

    def prefix(self, f: int) -> tuple:
        n, seq = next(iter(self.groups[f].values()))
        return seq[:n]

    def sequences(self) -> dict[int, tuple]:
        return {g: s for group in self.groups.values() for g, (_, s) in group.items()}


# ---- layered index ----
def share_suffixes(prefix: tuple, graphs: dict[int, tuple[Host, list[int]]], rare: Rarity) -> dict[int, tuple]:
    """Sequences that share entries below a common prefix.

    ``graphs``: each guest with the image of the prefix.  At a node the possible next entries of all guests are counted and the
    one held by most guests becomes their next entry; the others stay and repeat; a type with one owner ends sharing."""
    out: dict[int, tuple] = {}
    work = [(prefix, {g: list(image) for g, (_, image) in graphs.items()})]
    while work:
        seq, held = work.pop()
        for g in [g for g, image in held.items() if len(image) == len(graphs[g][0].labels)]:
            out[g] = seq
            del held[g]
        while held:
            owners: dict = {}
            for g, image in held.items():
                host = graphs[g][0]
                for v in sorted(set(range(len(host.labels))) - set(image)):
                    e = entry_of(host, v, image)
                    if e[1] >= 0 or not seq:
                        owners.setdefault(e, {}).setdefault(g, v)
            best = min(owners, key=lambda e: (-len(owners[e]), e), default=None)
            if best is None or len(owners[best]) < 2:
                for g, image in held.items():
                    host = graphs[g][0]
                    full = order(host, rare, "rare", tuple(image))
                    out[g] = seq + tuple(entry_of(host, full[i], full[:i]) for i in range(len(image), len(full)))
                break
            taken = {g: [*held.pop(g), v] for g, v in owners[best].items()}
            work.append(((*seq, best), taken))
    return out


def feature_levels(codes: dict[int, str], rare: Rarity) -> list[dict[int, tuple[str, dict[int, list[int]]]]]:
    """Groups of features under common sub-features, level by level: ``{sub id: (code, members)}``.  Stops when no group
    has two members."""
    levels, current = [], dict(codes)
    while True:  # ends, for a group's code is smaller than its members
        hosts = {f: from_code(c) for f, c in current.items()}
        holds: dict[str, set] = {}
        for f, h in hosts.items():
            for size in range(2, len(h.labels)):
                for s in connected_subsets(h, size):
                    holds.setdefault(induced_code(h, s), set()).add(f)
        left, groups = set(hosts), {}
        names = sorted(holds)
        while True:
            ranked = [(len(from_code(c).labels) * (r - 1) / r, c) for c in names if (r := len(holds[c] & left)) >= 2]
            if not ranked:
                break
            _, code = min(ranked, key=lambda x: (-x[0], x[1]))
            groups[len(groups) + 1] = (code, sorted(holds[code] & left))
            left -= holds[code]
        if not groups:
            break
        levels.append(groups)
        current = {i: c for i, (c, _) in groups.items()}
    return levels


def feature_sequences(codes: dict[int, str], rare: Rarity, multi_level: bool = True) -> dict[int, tuple]:
    """Each feature's sequence, starting with its group's sub-feature, from the top level down."""
    return _feature_sequences(codes, rare, feature_levels(codes, rare) if multi_level else [])


def _feature_sequences(codes: dict[int, str], rare: Rarity, levels: list) -> dict[int, tuple]:
    starts: dict[int, tuple] = {}
    upper: dict[int, tuple] = {}
    for groups in reversed(levels):
        fresh = {}
        for i, (code, _) in groups.items():
            g = from_code(code)
            above = upper.get(i)
            fresh[i] = with_prefix(above, g, rare) if above else encode(g, order(g, rare))
        upper = {m: fresh[i] for i, (_, members) in groups.items() for m in members}
    for f, code in codes.items():
        g = from_code(code)
        starts[f] = (with_prefix(upper[f], g, rare) if f in upper else None) or encode(g, order(g, rare))
    return starts


def layered_trie(index: LocalIndex, hosts: dict[int, Host], multi_level: bool = True, suffix_sharing: bool = True) -> tuple[Trie, int]:
    """One trie for all groups under an artificial root, and its number of levels."""
    root, levels = Trie(), feature_levels(index.codes, index.rare) if multi_level else []
    starts = _feature_sequences(index.codes, index.rare, levels)
    for f in sorted(index.groups):
        prefix = starts.get(f, ())
        members = {}
        for g in index.groups[f]:
            image = min(mappings(prefix, hosts[g], (), True)) if prefix else ()
            members[g] = (hosts[g], list(image))
        if suffix_sharing and prefix:
            seqs = share_suffixes(prefix, members, index.rare)
        else:
            seqs = {g: encode(h, order(h, index.rare, "rare", tuple(image))) for g, (h, image) in members.items()}
        for g in sorted(seqs):
            root.add(seqs[g], g)
    return root, 1 + len(levels)


def guest_hosts(index: LocalIndex) -> dict[int, Host]:
    return {g: decode(s, index.directed) for g, s in index.sequences().items()}
