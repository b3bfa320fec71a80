"""Token counts by the whole-token shortcut.

Nulls and empty texts count zero; repeated rows are counted each; an empty table
gives an empty result; columns other than the id and the text are ignored.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.llm.common import trimmed
from spgraph.llm.tokens import piece_counter


def count_tokens(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, n_bytes, n_tokens)`` of every whole text under a byte-level vocabulary file."""

    def run(batches):
        counter = piece_counter(tokenizer)
        for batch in batches:
            counts = [counter.count(x) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(counts, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long").alias("n_bytes"), F.col(text_col).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(trimmed(run), f"doc_id {kind}, n_bytes long, n_tokens long")
