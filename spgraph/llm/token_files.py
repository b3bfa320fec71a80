"""Token ids as flat unsigned integer files with 64-bit document offsets.

``shard-00000.bin`` holds ids only, 16 bits each while the vocabulary allows it,
else 32.  ``shard-00000.idx`` holds 64-bit integers: the number of documents,
their ids, and the offsets of their first ids within the shard and of its end.
``manifest.json`` holds the width and each shard's base, a prefix sum over the
shards, so that base plus offset is a position in the whole corpus.

Documents are ordered by id; shards are ranges of ids.  Missing ids come last and
are written as the smallest 64-bit integer; repeated ids are ordered by their
tokens; nulls and empty texts are the end id alone; an empty table gives a
manifest without documents.  Columns other than the id and the text are ignored.
"""

from __future__ import annotations

import json
import zlib
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spgraph.llm.common import trimmed
from spgraph.llm.files import Writer, local_path, mapped
from spgraph.llm.tokens import load, word_encoder
from spgraph.storage import new_path

NO_ID = -(1 << 63)


def id_bounds(docs: DataFrame, id_col: str, shards: int) -> list[int]:
    """Ids at which shards begin, from quantiles of the id column alone (at most ``shards - 1`` numbers)."""
    if shards < 2:
        return []
    parts = [k / shards for k in range(1, shards)]
    found = docs.select(F.percentile_approx(id_col, parts, 10 * shards + 1000)).head()[0]
    return sorted(set(found or []))


def encode(docs: DataFrame, tokenizer: str, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", dtype: str = "<u4", bounds: list[int] | None = None) -> DataFrame:
    """``(doc_id, shard, ids)``: each whole text's ids and the end id, packed as ``dtype``."""
    edges = np.array(bounds or [], np.int64)

    def run(batches):
        encoder = word_encoder(tokenizer, end_id)
        for batch in batches:
            ids = [encoder.ids(x) for x in batch.column(1).to_pylist()]
            if dtype != "<u4":
                ids = [np.frombuffer(x, "<u4").astype(dtype).tobytes() for x in ids]
            keys = batch.column(0)
            shard = np.where(keys.is_null().to_numpy(zero_copy_only=False), edges.size, np.searchsorted(edges, keys.fill_null(0).to_numpy(zero_copy_only=False), "right"))
            yield pa.RecordBatch.from_arrays([keys, pa.array(shard.astype(np.int32)), pa.array(ids, pa.binary())], names=["doc_id", "shard", "ids"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(trimmed(run), "doc_id long, shard int, ids binary")


def write_tokens(docs: DataFrame, tokenizer: str, path: str | None = None, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", shards: int | None = None) -> str:
    """Write every document's ids to flat files under ``path`` (default: a new shared folder); returns the path."""
    spark = docs.sparkSession
    path = path or new_path(spark, "tokens")
    shards = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dtype = "<u2" if max(load(tokenizer).get_vocab_size(), end_id + 1) <= 1 << 16 else "<u4"
    bounds = id_bounds(docs, id_col, shards)

    def write(batches):
        shard, out, keys, sizes = None, None, [], []

        def close():
            out.close()
            index = Writer(f"{path}/shard-{shard:05d}.idx")
            offsets = np.concatenate([[0], np.cumsum(np.array(sizes, np.int64))])
            index.write(np.concatenate([[len(keys)], np.array(keys, np.int64), offsets]).astype("<i8").tobytes())
            index.close()
            return pa.RecordBatch.from_pydict({"shard": pa.array([shard], pa.int32()), "docs": pa.array([len(keys)], pa.int64()), "tokens": pa.array([int(offsets[-1])], pa.int64())})

        for batch in batches:
            for key, at, ids in zip(*(batch.column(c).to_pylist() for c in range(3)), strict=True):
                if at != shard:
                    if out is not None:
                        yield close()
                    shard, out, keys, sizes = at, Writer(f"{path}/shard-{at:05d}.bin"), [], []
                out.write(ids)
                keys.append(NO_ID if key is None else key)
                sizes.append(len(ids) // int(dtype[-1]))
        if out is not None:
            yield close()

    encoded = encode(docs, tokenizer, end_id, id_col, text_col, dtype, bounds)
    placed = encoded.repartitionById(len(bounds) + 1, F.col("shard")).sortWithinPartitions(F.col("shard"), F.col("doc_id").asc_nulls_last(), "ids")
    made = {r.shard: r for r in placed.mapInArrow(trimmed(write), "shard int, docs long, tokens long").collect()}  # one row a shard
    order = sorted(made)
    bases = [0, *accumulate(made[k].tokens for k in order)]
    manifest = {"dtype": dtype, "shards": order, "docs": [made[k].docs for k in order], "bases": bases}
    _put(spark, f"{path}/manifest.json", json.dumps(manifest))
    return path


def _put(spark: SparkSession, uri: str, text: str) -> None:
    if local_path(uri) is not None:
        out = Writer(uri)
        out.write(text.encode())
        out.close()
        return
    where = spark._jvm.org.apache.hadoop.fs.Path(uri)
    stream = where.getFileSystem(spark._jsc.hadoopConfiguration()).create(where, True)
    stream.write(bytearray(text.encode()))
    stream.close()


def manifest_of(spark: SparkSession, path: str) -> dict:
    return json.loads("".join(r.value for r in spark.read.text(f"{path}/manifest.json").collect()))


def read_tokens(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """``(doc_id, start, n_tokens, ids_crc32[, ids])`` of every document, from the memory-mapped files.

    ``ids_crc32`` is over the ids as little-endian unsigned 32-bit integers.
    """
    manifest = manifest_of(spark, path)
    shards, bases, dtype = manifest["shards"], manifest["bases"], manifest["dtype"]
    kind = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids

    def read(batches):
        for batch in batches:
            for k in batch.column(0).to_pylist():
                index = mapped(f"{path}/shard-{shards[k]:05d}.idx", "<i8")
                ids = mapped(f"{path}/shard-{shards[k]:05d}.bin", dtype)
                n = int(index[0])
                keys, offsets = index[1 : n + 1], index[n + 1 :]
                for at in range(0, n, 4096):
                    cut = offsets[at : min(at + 4096, n) + 1].tolist()
                    own = [np.asarray(ids[a:b]).astype("<u4") for a, b in zip(cut, cut[1:], strict=False)]
                    key = np.asarray(keys[at : at + 4096])
                    columns = [
                        pa.array(key, mask=key == NO_ID),
                        pa.array(np.array(cut[:-1], np.int64) + bases[k]),
                        pa.array([x.size for x in own], pa.int64()),
                        pa.array([zlib.crc32(x.tobytes()) for x in own], pa.int64()),
                    ]
                    if with_ids:
                        columns.append(pa.array([x.astype(np.int32) for x in own], pa.list_(pa.int32())))
                    yield pa.RecordBatch.from_arrays(columns, names=[x.split()[0] for x in kind.split(", ")])

    return spark.range(0, len(shards), 1, max(1, len(shards))).mapInArrow(trimmed(read), kind)
