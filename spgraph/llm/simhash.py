"""SimHash near-duplicates through an inverted index on byte positions.

A fingerprint has eight positional bytes.  Two fingerprints that differ in at
most ``max_bits`` bits share at least ``8 - max_bits`` of them, so a pair counts
as a candidate once its tally of shared positional bytes reaches that minimum.
Single bytes make posting lists of N/256 fingerprints and N^2/32 increments, so
the tally is taken depth-first: a posting list is refined by one further
position at a time, in position order, and a list of depth ``8 - max_bits``
holds exactly the pairs whose tally has reached the minimum.  These lists
(70 for four bits) are what the index stores; members of a list are then
verified by the number of differing bits.

A list longer than ``block`` is cut into blocks and each pair of blocks becomes
a task of its own.  No task emits all pairs of a list: only a spanning forest of
its verified links leaves it, which keeps every component and is linear.  Lists
that long are found by the same pruning that association mining uses: all their
positional bytes must be that frequent themselves.

Fingerprints may have several parts of 64 bits; a list then belongs to one part, and
the bits of all parts are verified.  :data:`NARROW` is one part linked at four
bits; :func:`wide` links texts that share a stated share of their shingles, which
64 bits cannot tell: at a similarity of 0.8 they differ in ten bits of 64.  Its
links are those of the sets themselves (:mod:`spgraph.llm.shingle_sets`).

Nulls and texts without words have fingerprint zero.  Vertices are fingerprints,
not ids, so rows without an id link others as any row does; a component without
any id has none for its name (null).  Rows of a repeated id are told apart by
their texts; equal rows share a fingerprint, hence a component; an empty table
gives an empty result; columns other than the id and the text are ignored.
"""

from __future__ import annotations

import math
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.components import contract
from spgraph.llm import shingle_sets
from spgraph.llm.common import trimmed
from spgraph.llm.sieve import Sieve
from spgraph.storage import materialize

SEED = 42
#: Shingles whose bits are summed at once; bounds memory on very long texts.
SLICE = 1 << 15


def shingle_hashes(data: bytes, width: int) -> np.ndarray:
    """XXH64 of every shingle of ``width`` words of ``data`` (UTF-8, A-Z lower-cased), repeats included."""
    words = data.lower().split()  # on bytes: A-Z only, and exactly the six ASCII white-space bytes
    n = len(words)
    if n == 0:
        return np.zeros(0, np.uint64)
    joined, digest = b" ".join(words), xxhash.xxh64_intdigest
    if n <= width:
        return np.array([digest(joined, SEED)], np.uint64)
    sizes = np.fromiter(map(len, words), np.int64, n)
    ends = np.cumsum(sizes) + np.arange(n)
    first, last = (ends - sizes)[: n - width + 1].tolist(), ends[width - 1 :].tolist()
    return np.array([digest(joined[a:b], SEED) for a, b in zip(first, last, strict=True)], np.uint64)


def majority(hashes: np.ndarray) -> int:
    """64 bits, each set if it is set in over half the hashes."""
    ones = np.zeros(64, np.int64)
    for at in range(0, hashes.size, SLICE):
        bits = np.unpackbits(hashes[at : at + SLICE].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > hashes.size, bitorder="little").view(np.uint64)[0])


def remixed(hashes: np.ndarray, k: int) -> np.ndarray:
    """The hashes themselves for ``k`` = 0, else other hashes of theirs."""
    if k == 0:
        return hashes
    x = hashes + np.uint64((k * 0x9E3779B97F4A7C15) % (1 << 64))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def fingerprint(data: bytes, width: int = 4) -> int:
    """The unsigned 64-bit SimHash of ``data``, repeats of a shingle counting each."""
    return majority(shingle_hashes(data, width))


def name_of(parts: np.ndarray) -> np.ndarray:
    """A signed long for each row of fingerprint parts: the part itself if there is one, else a hash of all."""
    out = parts[:, 0].copy()
    for k in range(1, parts.shape[1]):
        out = remixed(out, k) ^ parts[:, k]
    return out.view(np.int64)


class Shape:
    """How fingerprints are made and linked.

    ``parts`` of 64 bits each over shingles of ``width`` words; a pair links at
    ``max_bits`` differing bits of all; its tally must reach ``depth`` shared
    positional bytes within a part, which fewer than ``parts * (9 - depth)``
    differing bits guarantee.  ``distinct`` counts a repeated shingle once.  With a
    ``similarity``, pairs link by that of their sets instead, and a set has a name.
    """

    def __init__(self, width: int, parts: int, max_bits: int, depth: int, distinct: bool, similarity: float | None = None):
        self.width, self.parts, self.max_bits, self.depth, self.distinct, self.similarity = width, parts, max_bits, depth, distinct, similarity

    def set_of(self, data: bytes) -> np.ndarray:
        hashes = shingle_hashes(data, self.width)
        return np.unique(hashes) if self.distinct else hashes

    def parts_of_set(self, hashes: np.ndarray) -> list[int]:
        return [majority(remixed(hashes, k)) for k in range(self.parts)]

    def parts_of(self, data: bytes) -> list[int]:
        return self.parts_of_set(self.set_of(data))

    @property
    def columns(self) -> list[str]:
        return [f"f{k}" for k in range(self.parts)]


#: 64 bits over four words, linked at four bits: all such pairs share four positional bytes.
NARROW = Shape(width=4, parts=1, max_bits=4, depth=4, distinct=False)


def wide(similarity: float = 0.8, width: int = 5, parts: int = 4, depth: int = 3, spread: float = 1.6) -> Shape:
    """A shape that links texts by the share of ``width``-word shingles that they have in common.

    Two sets with Jaccard similarity s differ in a share acos(2s / (1 + s)) / pi of
    their bits on average; ``spread`` standard deviations are allowed above that
    where fingerprints alone are linked (:func:`links`).
    """
    share = math.acos(2 * similarity / (1 + similarity)) / math.pi
    bits = 64 * parts
    return Shape(width, parts, round(bits * share + spread * math.sqrt(bits * share * (1 - share))), depth, True, similarity)


def row_key(id_col: str, text_col: str):
    """A long that tells rows apart by their id and text; equal rows share it."""
    return F.xxhash64(F.col(id_col).isNull(), F.col(id_col), F.col(text_col).isNull(), F.col(text_col))


def fingerprints(docs: DataFrame, shapes: list[Shape], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(row, doc_id, s0, s1, ...)`` for every row: its key, and for each shape a struct of ``fp``, its name, its parts as signed longs, and what a shape with a similarity indexes of the set."""
    data = docs.select(F.col(text_col).cast("binary").alias("data"))
    common = [None if s.similarity is None else shingle_sets.common_of(data, s) for s in shapes]
    more = [{} if s.similarity is None else shingle_sets.INDEXED for s in shapes]
    kinds = ["struct<" + ",".join(f"{c}:{t}" for c, t in ({"fp": "bigint"} | dict.fromkeys(s.columns, "bigint") | m).items()) + ">" for s, m in zip(shapes, more, strict=True)]

    def made(texts, s, common, more):
        sets = [s.set_of(x or b"") for x in texts]
        found = np.array([s.parts_of_set(x) for x in sets], np.uint64).reshape(-1, s.parts)
        names = name_of(found) if s.similarity is None else np.array([shingle_sets.name_of_set(x) for x in sets], np.int64)
        arrays = [pa.array(names), *(pa.array(np.ascontiguousarray(found[:, k]).view(np.int64)) for k in range(s.parts))]
        arrays += shingle_sets.indexed(sets, s, common) if more else []
        return pa.StructArray.from_arrays(arrays, names=["fp", *s.columns, *more])

    def run(batches):
        for batch in batches:
            # A few texts at a time: they may be long.
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = part.column(2).to_pylist()
                columns = [made(texts, *x) for x in zip(shapes, common, more, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *columns], names=["row", "doc_id", *(f"s{k}" for k in range(len(shapes)))])

    rows = docs.select(row_key(id_col, text_col).alias("row"), F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("data"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(trimmed(run), ", ".join(["row long", f"doc_id {kind}", *(f"s{k} {x}" for k, x in enumerate(kinds))]))


def masks(depth: int) -> list[int]:
    """One mask for each set of ``depth`` byte positions, as signed longs."""
    out = [sum(0xFF << 8 * p for p in chosen) for chosen in combinations(range(8), depth)]
    return [x - (1 << 64) if x >= 1 << 63 else x for x in out]


def _by_part(fps: DataFrame, shape: Shape):
    """A row for each part of a fingerprint: its number ``k`` and value ``f``, next to all parts."""
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.col(c).alias("f")) for k, c in enumerate(shape.columns)]))
    return fps.select(*shape.columns, each.alias("t")).select(*shape.columns, "t.k", "t.f")


def postings(parts: DataFrame, shape: Shape, depth: int | None = None) -> DataFrame:
    """``(list, f0, ...)``: the inverted index; ``list`` names a part, a set of positions and the bytes there.

    Names are hashes: should two lists share one, they are verified together and nothing is lost.
    """
    chosen = F.explode(F.array(*[F.lit(m).cast("long") for m in masks(depth or shape.depth)])).alias("mask")
    return parts.select("*", chosen).select(F.xxhash64("k", "mask", F.col("f").bitwiseAND(F.col("mask"))).alias("list"), *shape.columns)


def _differ(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Differing bits of fingerprints, the last axis being their parts."""
    found = np.bitwise_count(a[..., 0] ^ b[..., 0]).astype(np.int16)
    for k in range(1, a.shape[-1]):
        found += np.bitwise_count(a[..., k] ^ b[..., k])
    return found


def _forest(fps: np.ndarray, max_bits: int, step: int = 256) -> tuple[np.ndarray, np.ndarray]:
    """Spanning forest of the links among ``fps``: breadth-first, with work in numpy and memory linear."""
    left, ends = fps, ([], [])
    while len(left):
        wave, left = left[:1], left[1:]
        while len(wave) and len(left):
            parent = np.full(len(left), -1)
            for at in range(0, len(wave), step):
                open_ = np.flatnonzero(parent < 0)
                near = _differ(left[open_, None], wave[None, at : at + step]) <= max_bits
                hit = near.any(axis=1)
                parent[open_[hit]] = near[hit].argmax(axis=1) + at
            got = parent >= 0
            ends[0].append(wave[parent[got]])
            ends[1].append(left[got])
            wave, left = left[got], left[~got]
    none = fps[:0]
    return np.concatenate([none, *ends[0]]), np.concatenate([none, *ends[1]])


def _links(keys: np.ndarray, fps: np.ndarray, max_bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Links of whole lists: ``keys`` sorted, one run a list."""
    heads = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    sizes = np.diff(np.r_[heads, keys.size])
    two = heads[sizes == 2]
    a, b = fps[two], fps[two + 1]
    near = _differ(a, b) <= max_bits
    ends = ([a[near]], [b[near]])
    for at, n in zip(heads[sizes > 2].tolist(), sizes[sizes > 2].tolist(), strict=True):
        x, y = _forest(fps[at : at + n], max_bits)
        ends[0].append(x)
        ends[1].append(y)
    return np.concatenate(ends[0]), np.concatenate(ends[1])


def _verify(lists: DataFrame, shape: Shape) -> DataFrame:
    """``(list, f0, ...)`` to the verified links ``(i, j)``, names of fingerprints, of a spanning forest of each list."""
    max_bits, parts = shape.max_bits, shape.parts

    def run(batches):
        held_k, held_f = np.zeros(0, np.int64), np.zeros((0, parts), np.uint64)

        def out(k, f):
            a, b = (name_of(x) for x in _links(k, f, max_bits))
            pairs = np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1)
            pairs = np.unique(pairs, axis=0) if len(pairs) else pairs
            return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(pairs[:, c])) for c in (0, 1)], names=["i", "j"])

        for batch in batches:
            k = np.concatenate([held_k, batch.column(0).to_numpy(zero_copy_only=False)])
            f = np.stack([batch.column(1 + c).to_numpy(zero_copy_only=False).view(np.uint64) for c in range(parts)], axis=1)
            f = np.concatenate([held_f, f])
            if not k.size:
                continue
            cut = int(np.searchsorted(k, k[-1]))  # the last list may go on in the next batch
            if cut:
                yield out(k[:cut], f[:cut])
            held_k, held_f = k[cut:], f[cut:]
        if held_k.size:
            yield out(held_k, held_f)

    return lists.mapInArrow(trimmed(run), "i long, j long")


def long_lists(fps: DataFrame, shape: Shape, block: int) -> DataFrame | None:
    """``(list, blocks)`` of the posting lists with more than ``block`` members, None if there is none.

    Members of such a list have ``depth`` positional bytes, and pairs of them, that
    are that frequent alone; both are counted first, in tables that do not grow with
    the data (parts x 8 x 256 and parts x 28 x 65,536 rows), and usually end the search.
    """
    parts = _by_part(fps, shape)
    byte = lambda p: F.shiftrightunsigned("f", 8 * p).bitwiseAND(F.lit(255))
    each = F.explode(F.array(*[F.struct(F.lit(p).alias("p"), byte(p).alias("b")) for p in range(8)])).alias("t")
    counts = parts.select("k", each).groupBy("k", "t").count().where(F.col("count") > block).select("k", "t.p", "t.b").collect()
    frequent = {(k, p): [r.b for r in counts if (r.k, r.p) == (k, p)] for k in range(shape.parts) for p in range(8)}
    if max(sum(bool(frequent[k, p]) for p in range(8)) for k in range(shape.parts)) < shape.depth:
        return None
    inside = F.lit(0)
    for (k, p), bytes_ in frequent.items():
        if bytes_:
            inside = inside + ((F.col("k") == k) & byte(p).isin(bytes_)).cast("int")
    likely = parts.where(inside >= shape.depth)
    if shape.depth > 2:
        pairs = materialize(postings(likely, shape, 2).groupBy("list").count().where(F.col("count") > block).select("list"), "pairs")
        if not pairs.head(1):
            return None
    sizes = postings(likely, shape).groupBy("list").count()
    found = materialize(sizes.where(F.col("count") > block).select("list", F.ceil(F.col("count") / block).cast("int").alias("blocks")), "long")
    return found if found.head(1) else None


def links(fps: DataFrame, shape: Shape, block: int = 4096) -> DataFrame:
    """Distinct fingerprints ``(f0, ...)`` to links ``(i, j)`` of their names: all verified, and enough to connect every component."""
    index = postings(_by_part(fps, shape), shape)
    many = long_lists(fps, shape, block)
    if many is not None:
        # Each member goes to every pair of blocks that holds its own, so no task gets more than two blocks.
        own = F.pmod(F.xxhash64(*shape.columns, F.lit(7)), F.col("blocks")).cast("int")
        joined = index.join(many, "list", "left").withColumn("own", F.when(F.col("blocks").isNotNull(), own))
        spread = joined.withColumn("other", F.explode(F.when(F.col("blocks").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))))
        named = F.when(F.col("blocks").isNull(), F.col("list")).otherwise(F.xxhash64("list", F.least("own", "other"), F.greatest("own", "other")))
        index = spread.select(named.alias("list"), *shape.columns)
    partitions = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # Members in one order in all lists, so that forests of overlapping lists share most of their links.
    return _verify(index.repartition(partitions, "list").sortWithinPartitions("list", *shape.columns), shape).distinct()


def set_links(docs: DataFrame, fps: DataFrame, repeated: bool, shape: Shape, id_col: str, text_col: str, block: int) -> DataFrame:
    """Links ``(i, j)`` of names of sets ``fps(id, fp, f0, ..., n, tokens, rare, first)`` that are similar: enough to connect every component."""
    rows = docs.select(row_key(id_col, text_col).alias("row"), F.col(text_col).cast("binary").alias("data"))
    classes = materialize(contract(shingle_sets.candidates(fps, shape, block)).select(F.col("v").alias("fp"), F.col("comp").alias("class")), "candidates")
    roots = classes.select(F.col("class").alias("fp"), "class").distinct()
    members = materialize(fps.select(F.col("first").alias("row"), "fp").join(classes.unionByName(roots), "fp"), "members")
    return shingle_sets.exact_links(rows, members, shape, repeated)


def _repeated(rows: DataFrame) -> bool:
    """Whether any row occurs twice; only then are rows compared with each other."""
    return bool(rows.groupBy("row").count().where("count > 1").head(1))


def _rooted(names: DataFrame, found: DataFrame) -> DataFrame:
    """``names(n)`` with ``root``, one name of each component that the links ``found(i, j)`` make."""
    solved = contract(found).select(F.col("v").alias("_v"), "comp")
    return names.join(solved, names["n"] == solved["_v"], "left").select("n", F.coalesce("comp", "n").alias("root"))


def classify(docs: DataFrame, shapes: tuple[Shape, ...] = (NARROW,), id_col: str = "doc_id", text_col: str = "text", block: int = 4096) -> DataFrame:
    """``(row, doc_id, s0, ..., root)`` for every row of ``docs``: rows with the same ``root`` are one component."""
    marked = materialize(fingerprints(docs, list(shapes), id_col, text_col), "fingerprints")
    out = marked.select("row", "doc_id", *[F.struct(*[f"s{k}.{c}" for c in ("fp", *s.columns)]).alias(f"s{k}") for k, s in enumerate(shapes)])
    for k, shape in enumerate(shapes):
        # Rows with one name agree in the rest, so any of them gives it.
        key = f"s{k}" if shape.similarity is None else f"s{k}.fp"
        fps = materialize(marked.groupBy(F.col(key).alias("_key")).agg(F.first(f"s{k}").alias("s"), F.min("row").alias("first")).select("s.*", "first", F.monotonically_increasing_id().alias("id")), "distinct")
        if shape.similarity is None:
            found = links(fps.select(*shape.columns), shape, block)
        else:
            found = set_links(docs, fps, _repeated(marked), shape, id_col, text_col, block)
        classes = _rooted(fps.select(F.col("fp").alias("n")), found).select(F.col("n").alias("_n"), F.col("root").alias(f"c{k}"))
        out = out.join(classes, out[f"s{k}.fp"] == classes["_n"]).drop("_n")
    for k in range(1, len(shapes)):
        # A class of shape k makes one of all classes of the shapes before that it holds rows of.
        out = materialize(out, "classes")
        both = materialize(out.select("c0", F.col(f"c{k}").alias("c")).distinct(), "bonds")
        least = both.groupBy("c").agg(F.min("c0").alias("least"))
        bonds = both.join(least, "c").select(F.col("least").alias("i"), F.col("c0").alias("j")).where("i <> j")
        merged = _rooted(both.select(F.col("c0").alias("n")).distinct(), bonds).select(F.col("n").alias("_n"), F.col("root").alias("_c"))
        out = out.join(merged, out["c0"] == merged["_n"]).withColumn("c0", F.col("_c")).drop("_n", "_c")
    return out.select("row", "doc_id", *[f"s{k}" for k in range(len(shapes))], F.col("c0").alias("root"))


def near_duplicates(docs: DataFrame, shapes: tuple[Shape, ...] = (NARROW,), id_col: str = "doc_id", text_col: str = "text", block: int = 4096) -> DataFrame:
    """``(doc_id, s0, ..., component_id)`` for every row of ``docs``.

    Rows link by equal fingerprints or linked ones, under any of the shapes, or
    under a shape with a similarity by equal or similar sets of shingles;
    component_id is the smallest doc_id that can be reached, null if there is none.
    """
    rows = materialize(classify(docs, shapes, id_col, text_col, block), "rooted")
    named = rows.groupBy(F.col("root").alias("_root")).agg(F.min("doc_id").alias("component_id"))
    return rows.join(named, rows["root"] == named["_root"]).select("doc_id", *[f"s{k}" for k in range(len(shapes))], "component_id")


def keep_one(docs: DataFrame, shapes: tuple[Shape, ...] = (NARROW,), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` without near-duplicates: exactly one of each component, that with the smallest id.

    Of rows with that id but different texts it is any one, the same on each run; of
    equal rows one stays.  A row without an id stays only if none of its component has one.
    """
    rows = materialize(classify(docs, shapes, id_col, text_col), "rooted")
    first = rows.groupBy(F.col("root").alias("_root")).agg(F.min("doc_id").alias("_least"))
    least = rows.join(first, rows["doc_id"].eqNullSafe(first["_least"]) & (rows["root"] == first["_root"])).groupBy("_root").agg(F.min("row").alias("_row"))
    chosen = materialize(least.select("_row"), "chosen")
    # Texts are sent only where a bitmap of the rows to be left out can't tell that they stay.
    doubtful = Sieve(rows.select("row").join(chosen, rows["row"] == chosen["_row"], "left_anti").distinct(), "row").column("key")
    marked = docs.select(row_key(id_col, text_col).alias("key"), F.struct(F.col(id_col), F.length(text_col)).alias("also"), F.struct(*docs.columns).alias("whole")).withColumn("doubtful", doubtful)
    asked = marked.where("doubtful")
    kept = marked.where("not doubtful").unionByName(asked.join(chosen, asked["key"] == chosen["_row"], "left_semi"))
    if _repeated(rows):
        kept = kept.dropDuplicates(["key", "also"])
    return kept.select("whole.*")
