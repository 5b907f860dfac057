"""Near duplicates of vectors by an exact metric range join.

Cosine of at least ``threshold`` is a distance of at most ``e = sqrt(2 - 2 * threshold)`` between unit
vectors.  Each label of some size has pivots, a sample in hash order whose number grows with the cube root of the
label's rows; they split the label into cells by the nearest pivot.  A vector ``x`` at distance ``d`` of its own pivot
``p`` and ``d'`` of another pivot ``p'`` is copied to the other's cell if ``(d'^2 - d^2) / (2 |p p'|) <= e``.  No link is
lost: the left side is the distance of ``x`` from the plane of points as far from ``p`` as from ``p'``, all vectors of the
other's cell lie beyond that plane, so a partner there is at least so far.  By the triangle inequality
``|p p'| <= d + d'`` the rule is never wider than ``d' <= d + 2 e``.  Cells join independently.  Inside a cell rows
are sorted by their distance from its pivot, and only rows whose distances differ by at most ``e`` are compared, again by
the triangle inequality.  A cell of more than ``block_rows`` rows is dealt into blocks, each pair of blocks a task of bounded
size; a label without pivots is one cell.

A task counts the links of the cell's own vectors and reduces them to one row per vector, towards the
smallest id of its local component; pairs are never emitted.  Those links are joined by ``components``.

Only equal labels are compared.  Null labels and null, zero or non-finite vectors link with nothing; of rows
that repeat an id one counts; rows without an id have a row with no links and no component; vectors of different
lengths are not compared.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.llm.components import components
from graphsieve.llm.util import checkpoint, slices
from graphsieve.llm.vectors import by_length, cosines, matrix, norms, one_per_id, usable

#: Rows from which a label has pivots, and bytes of all pivots (they are sent to every task; the largest labels come first,
#: and beyond that the number of pivots no longer grows: results stay, cells are dealt into more blocks).
LEAST_ROWS, PIVOT_BYTES = 32, 64 << 20


def local_compare(left: np.ndarray, right: np.ndarray, ld: np.ndarray, rd: np.ndarray, reach: float):
    """``(left rows, right rows, cosines)`` of the blocks in which distances from the cell's pivot differ by at most ``reach``."""
    lo, ro = np.argsort(ld, kind="stable"), np.argsort(rd, kind="stable")
    rs, step = rd[ro], 256
    for at in range(0, len(lo), step):
        rows = lo[at : at + step]
        a, b = np.searchsorted(rs, ld[rows[0]] - reach, "left"), np.searchsorted(rs, ld[rows[-1]] + reach, "right")
        if b > a:
            yield rows, ro[a:b], left[rows] @ right[ro[a:b]].T


def local_links(left: np.ndarray, right: np.ndarray, lid: np.ndarray, rid: np.ndarray, ld: np.ndarray, rd: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Links of every left row, and for each left and right row the smallest id of its component here."""
    lu, ru = left / norms(left)[:, None], right / norms(right)[:, None]
    links = np.zeros((len(left), len(right)), dtype=bool)
    for rows, cols, s in local_compare(lu, ru, ld, rd, np.sqrt(max(0.0, 2 - 2 * threshold)) + 1e-6):
        hit = s >= threshold
        near = np.nonzero(np.abs(s - threshold) < 1e-9)
        if len(near[0]):
            hit[near] = cosines(left[rows[near[0]]], right[cols[near[1]]]) >= threshold
        links[np.ix_(rows, cols)] = hit & (lid[rows, None] != rid[None, cols])
    count = links.sum(axis=1)
    l_lab, r_lab = lid.copy(), rid.copy()
    li, ri = np.nonzero(count)[0], np.nonzero(links.any(axis=0))[0]
    if len(li):
        sub, far = links[np.ix_(li, ri)], np.iinfo(np.int64).max
        names = np.unique(np.concatenate([lid[li], rid[ri]]))
        lab = names.copy()  # one label per id: a row on both sides is one vector
        lp, rp = np.searchsorted(names, lid[li]), np.searchsorted(names, rid[ri])
        while True:
            before = lab.copy()
            for lo in range(0, len(li), 512):
                part = sub[lo : lo + 512]
                np.minimum.at(lab, lp[lo : lo + 512], np.where(part, lab[rp][None, :], far).min(axis=1))
                np.minimum.at(lab, rp, np.where(part, lab[lp[lo : lo + 512]][:, None], far).min(axis=0))
            lab = np.minimum(lab, lab[np.searchsorted(names, lab)])
            if (lab == before).all():
                break
        l_lab[li], r_lab[ri] = lab[lp], lab[rp]
    return count, l_lab, r_lab


def choose_pivots(clean: DataFrame) -> dict:
    """``{(label, length): unit vectors}``: the cube root of the rows, for the largest labels within ``PIVOT_BYTES``."""
    sizes = clean.groupBy("label", F.size("v").alias("dim")).agg(F.count("*").alias("n")).where(F.col("n") >= LEAST_ROWS)
    wanted, total = {}, 0
    for r in sizes.orderBy(F.desc("n"), "label", "dim").limit(10_000).collect():
        k = min(round(r["n"] ** (1 / 3)), (PIVOT_BYTES - total) // (8 * r["dim"]))
        if k >= 2:
            wanted[r["label"], r["dim"]] = (k, r["n"])
            total += 8 * k * r["dim"]
    if not wanted:
        return {}
    # about twice as many by hash, then the first of each label
    share = 1 << 40
    limits = clean.sparkSession.createDataFrame([(*key, k, min(share, 2 * share * (k + 4) // n)) for key, (k, n) in wanted.items()], T.StructType([clean.schema["label"], *(T.StructField(c, t) for c, t in (("dim", T.IntegerType()), ("k", T.LongType()), ("below", T.LongType())))]))
    some = clean.select("label", F.size("v").alias("dim"), "id", "v", F.pmod(F.xxhash64("id"), F.lit(share)).alias("h")).join(F.broadcast(limits), ["label", "dim"]).where(F.col("h") < F.col("below"))
    found: dict = {}
    for r in sorted(some.select("label", "dim", "k", "h", "id", "v").collect(), key=lambda r: (r["h"], r["id"])):
        own = found.setdefault((r["label"], r["dim"]), [])
        if len(own) < r["k"]:
            own.append(np.array(r["v"]) / np.linalg.norm(r["v"]))
    return {key: np.unique(np.stack(own), axis=0) for key, own in found.items() if len(own) > 1}


def cells_of(unit: np.ndarray, pivots: np.ndarray, between: np.ndarray, reach: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``(row, cell, whether it is the row's own cell, distance from the cell's pivot)`` of all cells that a row is sent to."""
    square = np.maximum(0, 2 - 2 * unit @ pivots.T)
    home = square.argmin(axis=1)
    rows = np.arange(len(unit))
    sent = square - square[rows, home][:, None] <= 2 * reach * between[home] + 1e-9
    sent[rows, home] = True
    r, cell = np.nonzero(sent)
    return r, cell, cell == home[r], np.sqrt(square[r, cell])


def near_duplicates(vectors: DataFrame, threshold: float = 0.98, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", block_rows: int = 2048) -> DataFrame:
    """``(id, n_links, component_id, kept)`` of every vector."""
    rows = one_per_id(vectors.select(id_col, vec_col, label_col), id_col, label_col, vec_col).select(F.col(id_col).alias("id"), F.col(label_col).alias("label"), F.col(vec_col).alias("v"))
    rows = checkpoint(rows)
    clean = rows.where(F.col("label").isNotNull() & usable(F.col("v")))
    pivots = choose_pivots(clean)
    between = {k: np.sqrt(np.maximum(0, 2 - 2 * p @ p.T)) for k, p in pivots.items()}
    reach = np.sqrt(max(0.0, 2 - 2 * threshold)) + 1e-6
    label_type = rows.schema["label"].dataType
    celled = T.StructType(
        [T.StructField("label", label_type), T.StructField("cell", T.LongType()), T.StructField("home", T.BooleanType()), T.StructField("far", T.DoubleType()), T.StructField("id", T.LongType()), T.StructField("v", T.ArrayType(T.DoubleType()))]
    )

    def assign(batches):
        for batch in batches:
            for part in slices(batch):
                labels = part.column(1).to_pylist()
                for dim, at in by_length(part.column(2)).items():
                    own_labels: dict = {}
                    for i in at.tolist():
                        own_labels.setdefault(labels[i], []).append(i)
                    for label, rows_at in own_labels.items():
                        own = part.take(pa.array(rows_at))
                        near = pivots.get((label, dim))
                        if near is None:
                            r, cell, home, far = np.arange(len(rows_at)), np.zeros(len(rows_at), np.int64), np.ones(len(rows_at), bool), np.zeros(len(rows_at))
                        else:
                            x = matrix(own.column(2))
                            r, cell, home, far = cells_of(x / norms(x)[:, None], near, between[label, dim], reach)
                        got = own.take(pa.array(r))
                        yield pa.RecordBatch.from_arrays([got.column(1), pa.array(cell.astype(np.int64) + dim * 1_000_003), pa.array(home), pa.array(far), got.column(0), got.column(2)], names=["label", "cell", "home", "far", "id", "v"])

    cells = clean.select("id", "label", "v").mapInArrow(assign, celled)
    sizes = cells.groupBy("label", "cell").agg(F.ceil(F.count("*") / block_rows).alias("n"))
    dealt = cells.join(sizes, ["label", "cell"]).withColumn("b", F.pmod(F.xxhash64("id"), F.col("n")))
    every = F.sequence(F.lit(0).cast("long"), F.col("n") - 1)
    single = dealt.where("n = 1").select("label", "cell", F.lit(0).cast("long").alias("i"), F.lit(0).cast("long").alias("j"), "home", F.lit(True).alias("right"), "far", "id", "v")
    lefts = dealt.where("n > 1 and home").withColumn("j", F.explode(every)).select("label", "cell", F.col("b").alias("i"), "j", "home", F.lit(False).alias("right"), "far", "id", "v")
    rights = dealt.where("n > 1").withColumn("i", F.explode(every)).select("label", "cell", "i", F.col("b").alias("j"), F.lit(False).alias("home"), F.lit(True).alias("right"), "far", "id", "v")
    linked = T.StructType([T.StructField("id", T.LongType()), T.StructField("n", T.LongType()), T.StructField("root", T.LongType())])

    def join(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        x, ids, far = matrix(group["v"].combine_chunks()), group["id"].to_numpy(), group["far"].to_numpy()
        li, ri = np.nonzero(group["home"].to_numpy(zero_copy_only=False))[0], np.nonzero(group["right"].to_numpy(zero_copy_only=False))[0]
        if not len(li) or not len(ri):
            return pa.table({"id": pa.array([], pa.int64()), "n": pa.array([], pa.int64()), "root": pa.array([], pa.int64())})
        count, l_lab, r_lab = local_links(x[li], x[ri], ids[li], ids[ri], far[li], far[ri], threshold)
        l_keep, r_keep = count > 0, r_lab != ids[ri]
        out = np.concatenate([ids[li][l_keep], ids[ri][r_keep]])
        return pa.table({"id": out, "n": np.concatenate([count[l_keep], np.zeros(r_keep.sum(), np.int64)]), "root": np.concatenate([l_lab[l_keep], r_lab[r_keep]])})

    found = checkpoint(single.unionByName(lefts).unionByName(rights).groupBy("label", "cell", "i", "j").applyInArrow(join, linked))
    counts = found.groupBy("id").agg(F.sum("n").alias("n_links")).withColumnRenamed("id", "_id")
    comps = components(found.select(F.col("id").alias("a"), F.col("root").alias("b"))).withColumnRenamed("id", "_cid")
    out = rows.select("id").join(counts, F.col("id") == F.col("_id"), "left").join(comps, F.col("id") == F.col("_cid"), "left")
    component = F.coalesce("component", "id")
    whole = out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (component == F.col("id")).alias("kept"))
    none = F.lit(None).cast("long")
    return whole.unionByName(vectors.where(F.col(id_col).cast("long").isNull()).select(none.alias(id_col), F.lit(0).cast("long").alias("n_links"), none.alias("component_id"), F.lit(None).cast("boolean").alias("kept")))
