"""Offset-mapped token attribution.

Each document is encoded once, as a whole.  Token character spans and section spans are both
sorted, so joining them is an interval merge inside the document.  A token that crosses a section
border goes to exactly one section, by rule:

``start``     the section of the token's first character (default)
``end``       the section of its last character
``majority``  the section with most of its characters, the earlier at a tie

Token spans are those of the byte-level tokenizer: a token that starts or ends inside a character
spans that whole character.  Sections are the lines of the text, each with its line feed.  Null and
empty texts give one section of zero characters and zero tokens, so every row shows up.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from graphsieve.llm.bpe import codec
from graphsieve.llm.util import arrow_map

RULES = ("start", "end", "majority")
SCHEMA = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("section", T.IntegerType()),
        T.StructField("start_char", T.LongType()),
        T.StructField("end_char", T.LongType()),
        T.StructField("n_tokens", T.LongType()),
        T.StructField("n_crossing", T.LongType()),
        T.StructField("doc_tokens", T.LongType()),
    ]
)


def token_spans(raw: bytes, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Character spans ``[start, end)`` of tokens that cover ``raw`` with these byte lengths."""
    ends = np.cumsum(lengths)
    starts = ends - lengths
    if raw.isascii():
        return starts, ends
    char = np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80) - 1
    return char[starts], char[ends - 1] + 1


def line_sections(text: str) -> np.ndarray:
    """Ends of the lines, in characters; the last line need no line feed."""
    if not text:
        return np.zeros(1, dtype=np.int64)
    ends = np.cumsum([len(line) + 1 for line in text.split("\n")])
    ends[-1] -= 1
    return ends[:-1] if len(ends) > 1 and ends[-1] == ends[-2] else ends


def allocate(starts: np.ndarray, ends: np.ndarray, section_ends: np.ndarray, rule: str = "start") -> np.ndarray:
    """Section of every token; sections touch each other and cover the text."""
    first = np.searchsorted(section_ends, starts, side="right")
    if rule == "start":
        return first
    last = np.searchsorted(section_ends, ends - 1, side="right")
    if rule == "end":
        return last
    out = first.copy()
    for i in np.nonzero(first != last)[0]:
        cuts = np.clip(section_ends[first[i] : last[i]], starts[i], ends[i])
        share = np.diff(np.concatenate([[starts[i]], cuts, [ends[i]]]))
        out[i] = first[i] + int(share.argmax())
    return out


def attribute_tokens(docs: DataFrame, file: str, rule: str = "start") -> DataFrame:
    """One row per document and section; tokens of a document's sections sum to ``doc_tokens``."""
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")

    def run(batch: pa.RecordBatch) -> dict:
        own = codec(file, "byte")
        sizes = own.byte_lengths()
        texts = batch.column(1).to_pylist()
        rows, section, start, end, count, crossing, total = [], [], [], [], [], [], []
        for i, (text, packed) in enumerate(zip(texts, own.encode_batch(texts))):
            text = text or ""
            cuts = line_sections(text)
            toks = np.frombuffer(packed, "<u4")
            s, e = token_spans(text.encode(), sizes[toks])
            at = allocate(s, e, cuts, rule)
            n = len(cuts)
            rows.append(np.full(n, i))
            section.append(np.arange(n, dtype=np.int32))
            start.append(np.concatenate([[0], cuts[:-1]]))
            end.append(cuts)
            count.append(np.bincount(at, minlength=n))
            over = np.searchsorted(cuts, e - 1, side="right") != np.searchsorted(cuts, s, side="right")
            crossing.append(np.bincount(at[over], minlength=n))
            total.append(np.full(n, len(toks)))
        take = pa.array(np.concatenate(rows))
        join = lambda x: np.concatenate(x).astype(np.int64)
        return {"doc_id": batch.column(0).take(take), "section": np.concatenate(section), "start_char": join(start), "end_char": join(end), "n_tokens": join(count), "n_crossing": join(crossing), "doc_tokens": join(total)}

    return arrow_map(docs.selectExpr("cast(doc_id as long) doc_id", "text"), run, SCHEMA)
