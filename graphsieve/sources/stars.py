"""Packing of star graphs from their lines, a batch of many graphs at a time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

LOW = np.iinfo(np.int64).min


def _keys(column: pa.Array) -> np.ndarray:
    """Keys as numbers in their order, null as the least one."""
    if pa.types.is_integer(column.type):
        return column.cast(pa.int64()).fill_null(LOW).to_numpy(zero_copy_only=False)
    return _ranks(column)[0].astype(np.int64)


def _ranks(column: pa.Array) -> tuple[np.ndarray, list]:
    """Each value's rank among the sorted distinct ones, -1 for null; and these."""
    coded = column.dictionary_encode()
    names = coded.dictionary.to_pylist()
    order = sorted(range(len(names)), key=names.__getitem__)
    rank = np.empty(len(names) + 1, np.int64)
    rank[order], rank[-1] = np.arange(len(names)), -1
    return rank[coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)], [names[i] for i in order]


def _numbered(gid: np.ndarray, key: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct ``(gid, key, label)`` in order: each row's number, the first number of the same key, and the row that
    stands for each number."""
    by = np.lexsort((label, key, gid))
    g, k, x = gid[by], key[by], label[by]
    other = np.r_[True, (g[1:] != g[:-1]) | (k[1:] != k[:-1])][: len(by)]
    new = other | np.r_[True, x[1:] != x[:-1]][: len(by)]
    at, number = np.cumsum(new) - 1, np.empty(len(by), np.int64)
    number[by] = at
    head = np.empty(len(by), np.int64)
    head[by] = np.maximum.accumulate(np.where(other, at, 0)) if len(by) else at
    return number, head, by[new]


def _starts(counts: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(counts)])


def _pack(rows: pa.Table, new: np.ndarray, spec) -> pa.RecordBatch:
    """One row for each graph of ``rows``, which are sorted by graph; ``new`` marks a graph's first row."""
    rows = rows.combine_chunks()
    column = lambda name: rows[name].chunk(0)
    gid, n = np.cumsum(new) - 1, int(new.sum())
    counts = column("part").is_valid().to_numpy(zero_copy_only=False)
    have = np.nonzero(counts & column("supp").is_valid().to_numpy(zero_copy_only=False))[0]
    hub, hub_names = _ranks(column("hub"))
    lines = rows.take(pa.array(have)).combine_chunks() if len(have) < len(gid) else rows
    line = lambda name: lines[name].chunk(0) if lines[name].num_chunks else pa.array([], lines[name].type)
    part, part_names = _ranks(line("part_label"))
    supp, supp_names = _ranks(line("supp_label"))
    own = gid[have]
    _, hub_at, hubs = _numbered(gid, _keys(column("o")) if "o" in rows.column_names else gid, hub)  # an order has itself as hub
    part_at, _, parts = _numbered(own, _keys(line("part")), part)
    supp_at, _, supps = _numbered(own, _keys(line("supp")), supp)
    n_hub, n_part, n_supp = (np.bincount(of, minlength=n) for of in (gid[hubs], own[parts], own[supps]))
    first = _starts(n_hub + n_part + n_supp)  # of a graph's vertices
    # positions inside the graph: hubs first, then parts, then suppliers, each by key
    h0, p0, s0 = _starts(n_hub)[:-1], _starts(n_part)[:-1] - n_hub, _starts(n_supp)[:-1] - n_hub - n_part
    h, p, s = hub_at[have] - h0[own], part_at - p0[own], supp_at - s0[own]

    names = pa.array([f"O:{x}" for x in hub_names] + [f"P:{x}" for x in part_names] + [f"S:{x}" for x in supp_names] + [None], pa.string())
    label = np.empty(first[-1], np.int64)
    for of, at, base, numbers, code in ((gid[hubs], h0, 0, hubs, hub), (own[parts], p0, len(hub_names), parts, part), (own[supps], s0, len(hub_names) + len(part_names), supps, supp)):
        label[first[of] + np.arange(len(of)) - at[of]] = np.where(code[numbers] < 0, len(names) - 1, base + code[numbers])

    code = line("code").to_numpy(zero_copy_only=False).astype(np.int64) if spec.edge_labelled else np.zeros(len(have), np.int64)
    by = np.lexsort((code, s, p, h, own))
    each = np.stack([own, h, p, s, code], axis=1)[by]
    each = each[np.r_[True, (each[1:] != each[:-1]).any(axis=1)][: len(by)]]
    own, h, p, s, code = each.T
    zero = np.zeros(len(own), np.int64)
    out, back, out_s, back_s = (zero, zero + 1, 2 * code, 2 * code + 1) if spec.directed else (zero, zero, code, code)
    # a link as one number: the vertex it leaves, where it goes, its code
    wide, codes = int((n_hub + n_part + n_supp).max()), 8
    link = lambda a, b, c: ((first[own] + a) * wide + b) * codes + c
    links = np.sort(np.concatenate([link(h, p, out), link(p, h, back), link(h, s, out), link(s, h, back), link(p, s, out_s), link(s, p, back_s)]))
    pair = links // codes if spec.edge_labelled else links  # with edge labels a pair of vertices has its smallest code alone
    links = links[np.r_[True, pair[1:] != pair[:-1]][: len(pair)]]
    vertex, to = np.divmod(links // codes, wide)
    ends = pa.StructArray.from_arrays([pa.array(to.astype(np.int32)), pa.array((links % codes).astype(np.int32))], names=["to", "code"])
    listed = lambda starts, values: pa.ListArray.from_arrays(pa.array(starts.astype(np.int32)), values)
    nbrs = listed(first, listed(_starts(np.bincount(vertex, minlength=first[-1])), ends))

    # what the form is made of besides labels: numbers of vertices, unlabelled vertices, lines
    bare = np.nonzero(label == len(names) - 1)[0]
    of = np.searchsorted(first, bare, side="right") - 1
    mark = np.concatenate([np.arange(n).repeat(3), of, own.repeat(4)])
    value = np.concatenate([np.stack([n_hub, n_part, n_supp], axis=1).ravel(), -1 - (bare - first[of]), each[:, 1:].ravel()])
    at = listed(_starts(np.bincount(mark, minlength=n)), pa.array(value[np.argsort(mark, kind="stable")].astype(np.int32)))
    starts = pa.array(np.nonzero(new)[0])
    many = np.bincount(gid[counts], minlength=n)
    return pa.RecordBatch.from_arrays([column("g").take(starts), listed(first, names.take(pa.array(label))), nbrs, pa.array(many), at], names=["graph_id", "labels", "nbrs", "lines", "at"])


def star_packer(spec):
    """A function for ``mapInArrow`` over lines sorted by ``g``; the last graph of a batch waits for the next batch."""

    def news(rows: pa.Table) -> np.ndarray:
        g = rows["g"].combine_chunks()
        key, null = _keys(g) if pa.types.is_integer(g.type) else _ranks(g)[0], g.is_null().to_numpy(zero_copy_only=False)
        return np.r_[True, (key[1:] != key[:-1]) | (null[1:] != null[:-1])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = []
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            if len(held) > 1 and held[0]["g"][0] == batch["g"][batch.num_rows - 1]:
                continue  # one graph so far
            rows = pa.Table.from_batches(held)
            new = news(rows)
            cut = int(np.nonzero(new)[0][-1])
            if cut:
                yield _pack(rows.slice(0, cut), new[:cut], spec)
                held = rows.slice(cut).to_batches()
        if held:
            rows = pa.Table.from_batches(held)
            yield _pack(rows, news(rows), spec)

    return run
