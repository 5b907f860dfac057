"""Byte-level encoding and decoding of whole texts (see ``bpe`` for the merge method).

Null and empty texts have no ids; repeated rows are encoded each for itself; other columns of
the input are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from graphsieve.llm.bpe import codec
from graphsieve.llm.util import arrow_map


def encode_documents(docs: DataFrame, file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, ids array<int>)`` of every document."""
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("ids", T.ArrayType(T.IntegerType()))])

    def run(batch: pa.RecordBatch) -> dict:
        packed = codec(file, "byte").encode_batch(batch.column(1).to_pylist())
        return {id_col: batch.column(0), "ids": [np.frombuffer(b, "<u4").astype(np.int32) for b in packed]}

    return arrow_map(docs.select(id_col, text_col), run, schema)


def decode_documents(encoded: DataFrame, file: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """``(id, text)``: ids back to text; special tokens stay."""
    schema = T.StructType([T.StructField(id_col, encoded.schema[id_col].dataType), T.StructField("text", T.StringType())])

    def run(batch: pa.RecordBatch) -> dict:
        own = codec(file, "byte")
        return {id_col: batch.column(0), "text": [None if ids is None else own.decode(ids) for ids in batch.column(1).to_pylist()]}

    return arrow_map(encoded.select(id_col, ids_col), run, schema)


DIGEST = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())])


def round_trip_digest(docs: DataFrame, file: str) -> DataFrame:
    """Encode, then decode from the ids, in one pass; hashes stand for ids and text."""

    def run(batch: pa.RecordBatch) -> dict:
        own = codec(file, "byte")
        out: dict = {"doc_id": batch.column(0), "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
        decimal = own.decimal.__getitem__
        for packed in own.encode_batch(batch.column(1).to_pylist()):
            ids = np.frombuffer(packed, "<u4").tolist()
            raw = own.decode_bytes(ids)
            out["n_tokens"].append(len(ids))
            out["ids_sha256"].append(hashlib.sha256(b",".join(map(decimal, ids))).hexdigest())
            out["decoded_sha256"].append(hashlib.sha256(raw.decode("utf-8", "replace").encode()).hexdigest())
        return out

    return arrow_map(docs.selectExpr("cast(doc_id as long) doc_id", "text"), run, DIGEST)
