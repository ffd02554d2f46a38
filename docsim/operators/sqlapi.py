"""The engine from SQL: table functions over one text, measures as SQL functions, views of signatures and pairs."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from docsim.functions.arrow import text_buffer
from docsim.functions.kernels import Spec, Windows, chunk_table

from .pairs import similar_pairs
from .signatures import signatures
from .verify import Highlight

_LONG = T.LongType()


@udtf(returnType=T.StructType([T.StructField("pos", _LONG), T.StructField("fp", _LONG)]))
class WindowsTable:
    """(pos, fp) of each window of w bytes; no rows for null or shorter texts."""

    def eval(self, text: str, w: int):
        for i, fp in enumerate(Windows(*text_buffer(pa.array([text], pa.string())), w).fp.tolist()):
            yield i, fp


@udtf(returnType=T.StructType([T.StructField("chunk_no", T.IntegerType()), T.StructField("start", _LONG), T.StructField("len", _LONG), T.StructField("hash", _LONG)]))
class ChunksTable:
    """(chunk_no, start, len, hash) of the content-defined chunks of one text."""

    def eval(self, text: str, w: int, n: int):
        _, *columns = chunk_table(Windows(*text_buffer(pa.array([text], pa.string())), w), n)
        yield from zip(*(c.tolist() for c in columns), strict=True)


FUNCTIONS = {
    "docsim_resemblance": "size(array_intersect(a, b)) / nullif(size(a) + size(b) - size(array_intersect(a, b)), 0)",
    "docsim_containment": "size(array_intersect(a, b)) / nullif(size(a), 0)",
    "docsim_agreement": "aggregate(zip_with(a, b, (x, y) -> if(x = y, 1, 0)), 0, (s, x) -> s + x) / nullif(size(a), 0)",
}


def register(spark: SparkSession) -> None:
    """Table functions ``docsim_windows(text, w)``, ``docsim_chunks(text, w, n)``, ``docsim_highlight(a, b)`` and the measures of FUNCTIONS.

    Measures are SQL expressions that Catalyst inlines, not Python.
    """
    for name, f in (("docsim_windows", WindowsTable), ("docsim_chunks", ChunksTable), ("docsim_highlight", Highlight)):
        spark.udtf.register(name, f)
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE RETURN {body}")


def create_views(docs: DataFrame, spec: Spec, t: float) -> None:
    """Temporary views ``signatures`` (doc_id, n_windows, sig) and ``similar_pairs``."""
    sigs = signatures(docs, spec.method, spec.w, spec.n)
    sigs.createOrReplaceTempView("signatures")
    similar_pairs(sigs, t).createOrReplaceTempView("similar_pairs")
