"""Document quality from a linear-chain conditional random field over lines.

Every line is good or bad.  A line's features are counts over its bytes (letters, capitals, digits, signs,
words, ...), its words that repeat the word before, a flag for a line said before in the document, and the same features of the line before
and the line after.  The chain's weights maximise the regularised conditional likelihood of line labels;
lines take their document's label, and a second pass gives lines of bad documents that look clearly good
the label good.  Forward-backward marginals, weighted by line length, give the share of good text; a logistic
fit on the training documents turns it (with the text's length) into a score.

Training takes at most ``max_train`` labelled documents, in hash order, of those with
``crc32(doc_id) mod 5 <> 0``; that bound is the only sample.  Labels, language, source and ids are never
features.  Null and empty texts get the score of a text without lines; repeated rows are scored each for
itself; a table without usable labels gives every text the score 0.5.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.llm.shingles import word_hashes
from graphsieve.llm.util import arrow_map, slices, tidy_worker

MAX_TRAIN = 3000
_SEGMENT = 256
#: Bytes of text scored at once.
BUFFER = 1 << 20


def _classes() -> np.ndarray:
    """Bit set of each byte: letter, capital, digit, space, end mark, quiet mark, sign, bar, shout."""
    bits = np.zeros(256, dtype=np.uint16)
    for b in range(256):
        c = chr(b)
        if b >= 0x80 or c.isalpha():
            bits[b] |= 1
        if "A" <= c <= "Z":
            bits[b] |= 2
        if "0" <= c <= "9":
            bits[b] |= 4
        if b in (32, 9, 11, 12, 13):
            bits[b] |= 8
        if c in ".?;:":
            bits[b] |= 16
        if c in ",-'\"()":
            bits[b] |= 32
        if b < 0x80 and not c.isalnum() and c not in " \t\n\r\v\f.?;:,-'\"()":
            bits[b] |= 64
        if c == "|":
            bits[b] |= 128
        if c == "!":
            bits[b] |= 256
    return bits


_BITS = _classes()
N_BASE = 18
N_FEATURES = 3 * N_BASE + 1


def line_features(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``(features, line bytes, lines of each text)``; lines of white space only are left out."""
    raws = [(t or "").encode("utf-8", "replace") for t in texts]
    buf = np.frombuffer(b"\n".join(raws) + b"\n", dtype=np.uint8)
    sizes = np.array([len(r) + 1 for r in raws])
    doc_end = np.cumsum(sizes)
    ends = np.nonzero(buf == 10)[0]
    starts = np.concatenate([[0], ends[:-1] + 1])
    owner = np.searchsorted(doc_end, ends, side="right")
    bits = _BITS[buf]
    total = lambda mask: np.add.reduceat((bits & mask) > 0, starts, dtype=np.int64)
    n = ends - starts
    space = total(8)
    keep = n > space
    letters, capitals, digits, stops, quiet, signs, bars, shouts = (total(m) for m in (1, 2, 4, 16, 32, 64, 128, 256))
    gap = (bits & 8) > 0
    gap |= buf == 10
    begins = gap.copy()
    begins[1:] = ~gap[1:] & gap[:-1]
    begins[0] = ~gap[0]
    words = np.add.reduceat(begins, starts, dtype=np.int64)
    same = np.zeros(len(buf), dtype=bool)
    same[1:] = (buf[1:] == buf[:-1]) & ((bits[1:] & 64) > 0)
    twice = np.add.reduceat(same, starts, dtype=np.int64)
    mixed = (buf.astype(np.uint64) + np.uint64(11)) * (np.arange(len(buf), dtype=np.uint64) - np.repeat(starts, n + 1).astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    mixed ^= mixed >> np.uint64(31)
    digest = np.add.reduceat(mixed * mixed, starts)
    echo = echoes(raws, starts)
    last = np.where(n > 0, buf[np.maximum(ends - 1, 0)], 10)
    head = buf[starts]
    starts, ends, owner, n, digest = starts[keep], ends[keep], owner[keep], n[keep], digest[keep]
    letters, capitals, digits, stops, quiet, signs, bars, shouts, space, words, twice, last, head, echo = (
        x[keep] for x in (letters, capitals, digits, stops, quiet, signs, bars, shouts, space, words, twice, last, head, echo)
    )
    order = np.lexsort((np.arange(len(n)), digest, owner))
    again = np.zeros(len(n))
    if len(n):
        so, sd = owner[order], digest[order]
        again[order[1:]] = (so[1:] == so[:-1]) & (sd[1:] == sd[:-1])
    size = np.maximum(n, 1).astype(float)
    w = np.maximum(words, 1).astype(float)
    base = np.stack(
        [
            np.log1p(n) / 6,
            letters / size,
            capitals / size * 4,
            digits / size * 4,
            space / size * 4,
            stops / w * 4,
            quiet / w * 2,
            np.minimum(signs / w, 4),
            bars / w * 2,
            shouts / w * 2,
            np.minimum(twice / w, 4),
            np.minimum(size / w / 10, 3),
            (bits_of(last) & (16 | 256)) > 0,
            (bits_of(head) & 2) > 0,
            n < 24,
            np.minimum(np.log1p(words) / 4, 2),
            again,
            echo / w * 2,
        ],
        axis=1,
    ).astype(np.float64)
    before, after = np.zeros_like(base), np.zeros_like(base)
    if len(n) > 1:
        joined = owner[1:] == owner[:-1]
        before[1:][joined] = base[:-1][joined]
        after[:-1][joined] = base[1:][joined]
    features = np.concatenate([base, before, after, np.ones((len(n), 1))], axis=1)
    return features, n, np.bincount(owner, minlength=len(texts))


def echoes(raws: list[bytes], starts: np.ndarray) -> np.ndarray:
    """Words of each line that equal the word before them."""
    h, at = word_hashes(raws)
    if not len(h):
        return np.zeros(len(starts), np.int64)
    same = np.zeros(len(h), np.int64)
    same[1:] = h[1:] == h[:-1]
    first = np.searchsorted(at, starts)
    total = np.concatenate([[0], np.cumsum(same)])
    return total[np.append(first[1:], len(h))] - total[first]


def bits_of(b: np.ndarray) -> np.ndarray:
    return _BITS[b]


def marginals(emission: np.ndarray, pair: np.ndarray, lines: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """``P(good)`` of each line, expected transitions, and the log partition sum, for chains of ``lines`` lines
    that stand one after another in ``emission`` (score of good against bad)."""
    out, moves, logz = np.zeros(len(emission)), np.zeros((2, 2)), 0.0
    starts = np.cumsum(lines) - lines
    step = np.exp(pair)
    level = np.ceil(np.log2(np.maximum(lines, 1))).astype(int)
    for lv in np.unique(level[lines > 0]):
        docs = np.nonzero((level == lv) & (lines > 0))[0]
        for lo in range(0, len(docs), 2048):
            part = docs[lo : lo + 2048]
            top = int(lines[part].max())
            at = starts[part][:, None] + np.arange(top)
            live = np.arange(top) < lines[part][:, None]
            e = np.where(live, emission[np.where(live, at, 0)], 0.0)
            peak = np.maximum(e, 0)
            node = np.stack([np.exp(-peak), np.exp(e - peak)], axis=2)
            fwd, bwd = np.zeros_like(node), np.ones_like(node)
            scale = np.ones((len(part), top))
            a = node[:, 0]
            for t in range(top):
                if t:
                    a = np.where(live[:, t, None], (a @ step) * node[:, t], a)
                s = np.where(live[:, t], a.sum(axis=1), 1.0)
                a = a / s[:, None]
                fwd[:, t], scale[:, t] = a, s
            for t in range(top - 2, -1, -1):
                b = (bwd[:, t + 1] * node[:, t + 1]) @ step.T / scale[:, t + 1, None]
                bwd[:, t] = np.where(live[:, t + 1, None], b, 1.0)
            post = fwd * bwd
            post /= post.sum(axis=2, keepdims=True)
            out[at[live]] = post[:, :, 1][live]
            if top > 1:
                joint = fwd[:, :-1, :, None] * step[None, None] * (node[:, 1:] * bwd[:, 1:])[:, :, None, :] / scale[:, 1:, None, None]
                moves += joint[live[:, 1:]].sum(axis=0)
            logz += float(np.log(scale)[live].sum() + peak[live].sum())
    return out, moves, logz


@dataclass
class Model:
    weights: np.ndarray
    pair: np.ndarray
    mean: np.ndarray
    spread: np.ndarray
    final: np.ndarray  # of log odds, log length, one
    empty: float

    def document_inputs(self, features: np.ndarray, n: np.ndarray, lines: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        x = (features - self.mean) / self.spread
        good, _, _ = marginals(x @ self.weights, self.pair, lines)
        owner = np.repeat(np.arange(len(lines)), lines)
        weight = np.bincount(owner, weights=n, minlength=len(lines))
        share = np.bincount(owner, weights=n * good, minlength=len(lines)) / np.maximum(weight, 1)
        odds = np.log((share + 0.01) / (1.01 - share))
        return np.stack([odds, np.log1p(weight) / 6, np.ones(len(lines))], axis=1), good

    def score(self, texts: list[str | None]) -> np.ndarray:
        if not texts:
            return np.zeros(0)
        features, n, lines = line_features(texts)
        inputs, _ = self.document_inputs(features, n, lines)
        return np.where(lines > 0, 1 / (1 + np.exp(-inputs @ self.final)), self.empty)


def _logistic(x: np.ndarray, y: np.ndarray, rounds: int = 30) -> np.ndarray:
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(x.shape[1])
        w += np.linalg.solve(h, x.T @ (y - p) - 1e-2 * w)
    return w


def fit(features: np.ndarray, n: np.ndarray, lines: np.ndarray, labels: np.ndarray, steps: int = 70) -> Model:
    """Train on documents with 0/1 labels; long documents are cut in chains of bounded length, nothing is dropped."""
    mean, spread = features.mean(axis=0), features.std(axis=0) + 1e-3
    mean[-1], spread[-1] = 0, 1
    x = (features - mean) / spread
    chains = np.concatenate([[min(_SEGMENT, c - s) for s in range(0, c, _SEGMENT)] for c in lines if c]).astype(int)
    line_label = np.repeat(labels, lines).astype(float)
    joined = np.ones(len(x), bool)
    joined[np.cumsum(chains) - chains] = False
    w, pair = np.zeros(x.shape[1]), np.zeros((2, 2))
    model = None
    for turn in range(2):
        m, v = np.zeros(len(w) + 4), np.zeros(len(w) + 4)
        b = line_label.astype(int)
        seen = np.zeros((2, 2))
        np.add.at(seen, (b[:-1][joined[1:]], b[1:][joined[1:]]), 1)
        for k in range(1, steps + 1):
            good, moves, _ = marginals(x @ w, pair, chains)
            g = np.concatenate([x.T @ (line_label - good) / len(x) - 1e-3 * w, ((seen - moves) / len(x) - 1e-3 * pair).ravel()])
            m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
            step = 0.15 * (m / (1 - 0.9**k)) / (np.sqrt(v / (1 - 0.99**k)) + 1e-8)
            w, pair = w + step[:-4], pair + step[-4:].reshape(2, 2)
        model = Model(w, pair, mean, spread, np.zeros(3), 0.5)
        inputs, good = model.document_inputs(features, n, lines)
        if not turn:
            # a line of a bad document that the first chain finds clearly good counts as good
            line_label = np.where((line_label == 0) & (good > 0.8), 1.0, line_label)
    held = lines > 0
    model.final = _logistic(inputs[held], labels[held].astype(float))
    none = labels[~held]
    model.empty = float((none.sum() + 0.2) / (len(none) + 1))
    return model


def neutral() -> Model:
    return Model(np.zeros(N_FEATURES), np.zeros((2, 2)), np.zeros(N_FEATURES), np.ones(N_FEATURES), np.zeros(3), 0.5)


def held_out(doc_id) -> F.Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, max_train: int = MAX_TRAIN) -> Model:
    """Fit on at most ``max_train`` labelled rows outside the held-out fifth."""
    chosen = (
        labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1))
        .select(F.col("doc_id").cast("long").alias("_l"), F.col("quality").cast("int").alias("_y"))
        .groupBy("_l")
        .agg(F.min("_y").alias("_y"))
        .where(~held_out("_l"))
        .orderBy(F.xxhash64("_l"), "_l")
        .limit(max_train)
    )
    rows = docs.select(F.col("doc_id").cast("long").alias("_d"), F.col("text").alias("_t")).join(F.broadcast(chosen), F.col("_d") == F.col("_l")).select("_d", "_y", "_t")
    schema = T.StructType([T.StructField("d", T.LongType()), T.StructField("y", T.IntegerType()), T.StructField("x", T.BinaryType()), T.StructField("n", T.BinaryType())])

    def run(batch: pa.RecordBatch) -> dict:
        tidy_worker()
        x, n, lines = line_features(batch.column(2).to_pylist())
        cut = np.cumsum(lines)[:-1]
        return {"d": batch.column(0), "y": batch.column(1), "x": [p[:, :N_BASE].astype("<f4").tobytes() for p in np.split(x, cut)], "n": [p.astype("<i4").tobytes() for p in np.split(n, cut)]}

    got = sorted(((r["d"], r["y"], r["x"], r["n"]) for r in arrow_map(rows, run, schema, BUFFER).collect()), key=lambda r: (r[0], r[2]))
    labels_ = np.array([r[1] for r in got])
    lines = np.array([len(r[3]) // 4 for r in got])
    if not len(got) or labels_.min() == labels_.max() or not lines.sum():
        return neutral()
    base = np.frombuffer(b"".join(r[2] for r in got), "<f4").reshape(-1, N_BASE).astype(float)
    n = np.frombuffer(b"".join(r[3] for r in got), "<i4").astype(np.int64)
    owner = np.repeat(np.arange(len(lines)), lines)
    before, after = np.zeros_like(base), np.zeros_like(base)
    joined = owner[1:] == owner[:-1]
    before[1:][joined], after[:-1][joined] = base[:-1][joined], base[1:][joined]
    return fit(np.concatenate([base, before, after, np.ones((len(base), 1))], axis=1), n, lines, labels_)


SCORED = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("score", T.DoubleType())])


def score_documents(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """``(doc_id, held_out, score, predicted)`` of every row."""

    def run(batch: pa.RecordBatch) -> dict:
        return {"doc_id": batch.column(0), "score": model.score(batch.column(1).to_pylist())}

    got = arrow_map(docs.selectExpr("cast(doc_id as long) doc_id", "text"), run, SCORED, BUFFER)
    return got.select("doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """Rows of ``docs`` with a score of at least ``threshold``, columns as they are."""
    at = docs.columns.index("text")

    def run(batches):
        tidy_worker()
        for batch in batches:
            for part in slices(batch, BUFFER):
                yield part.filter(pa.array(model.score(part.column(at).to_pylist()) >= threshold))

    return docs.mapInArrow(run, docs.schema)
