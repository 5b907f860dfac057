"""Functions for SQL: containment, canonical codes, sequences, mappings."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsieve.functions.canon import induced_code
from graphsieve.functions.kernel import Host, contains, mappings
from graphsieve.functions.sequence import Rarity, as_text, encode, order
from graphsieve.model import NEIGHBOUR


def _host(labels, nbrs) -> Host:
    return Host(list(labels), [[(x["to"], x["code"]) for x in row] for row in nbrs])


# Arrow arrays, not pandas: its conversion fails on neighbour lists of unequal length
@F.arrow_udf(T.BooleanType())
def graph_contains(labels: pa.Array, nbrs: pa.Array, guest_labels: pa.Array, guest_nbrs: pa.Array) -> pa.Array:
    """Whether the second packed graph occurs in the first."""
    out = []
    for a, b, c, d in zip(*(x.to_pylist() for x in (labels, nbrs, guest_labels, guest_nbrs))):
        g = _host(c, d)
        out.append(contains(encode(g, order(g, Rarity())), _host(a, b)))
    return pa.array(out, pa.bool_())


@F.arrow_udf(T.StringType())
def canonical_code(labels: pa.Array, nbrs: pa.Array) -> pa.Array:
    """Canonical text of a small packed graph."""
    return pa.array([induced_code(h, tuple(range(len(h.labels)))) for h in map(_host, labels.to_pylist(), nbrs.to_pylist())], pa.string())


@F.arrow_udf(T.StringType())
def growth_sequence(labels: pa.Array, nbrs: pa.Array) -> pa.Array:
    """Sequence of a packed graph in vertex order."""
    return pa.array([as_text(encode(h, order(h, Rarity(), "id"))) for h in map(_host, labels.to_pylist(), nbrs.to_pylist())], pa.string())


PACKED_TYPE = T.StructType([T.StructField("labels", T.ArrayType(T.StringType())), T.StructField("nbrs", T.ArrayType(T.ArrayType(NEIGHBOUR)))])


class EnumerateMappings:
    """All mappings of a guest in a host, one row each, as joined host vertices."""

    def eval(self, labels: list, nbrs: list, guest_labels: list, guest_nbrs: list):
        conv = lambda rows: [[(x["to"], x["code"]) for x in row] for row in rows]
        g = Host(list(guest_labels), conv(guest_nbrs))
        for m in mappings(encode(g, order(g, Rarity(), "id")), Host(list(labels), conv(nbrs))):
            yield (",".join(map(str, m)),)


def register(spark: SparkSession) -> None:
    """``graph_contains``, ``canonical_code``, ``growth_sequence`` and the table function ``enumerate_mappings``."""
    spark.udf.register("graph_contains", graph_contains)
    spark.udf.register("canonical_code", canonical_code)
    spark.udf.register("growth_sequence", growth_sequence)
    spark.udtf.register("enumerate_mappings", F.udtf(EnumerateMappings, returnType="mapping string"))
