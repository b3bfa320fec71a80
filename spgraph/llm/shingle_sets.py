"""Links between texts whose sets of shingles have a Jaccard similarity of at least a stated value, checked on the sets.

Two sets of similarity s share at least ``s * n`` shingles, ``n`` being the larger
size, so in any one order of all shingles the first ``n - ceil(s * n) + 1`` of
each have one in common.  These are indexed, in an order that puts shingles last
which a sample of the texts shows to be common; the order bears on speed only.

Lists give candidates: sizes must allow s, and the fingerprints may differ in
``LOOSE`` of 256 bits.  That is far above what s allows (at s = 0.8 the worst
case, 4 shingles of 5, differs in 48 bits with a deviation of 6.3, and exceeds
``LOOSE`` in about 2 of 10^11 pairs); it only keeps texts with a common line from
becoming one class.  Each class of candidates is then linked by its sets alone,
all pairs of it being compared, in blocks.
"""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.llm.common import trimmed
from spgraph.llm.sieve import Sieve

#: Differing bits of 256 up to which members of a list are candidates.
LOOSE = 96
#: One text in so many is looked at for common shingles; at most COMMON of them are told to the workers.
SAMPLE, COMMON = 16, 1 << 15
#: Hashes before the common ones that a bucket is meant for.
PER_BUCKET = 1 << 20


def name_of_set(hashes: np.ndarray) -> int:
    """A signed long for a sorted set of shingle hashes."""
    return int(np.uint64(xxhash.xxh64_intdigest(hashes.tobytes(), 42)).view(np.int64))


class Common:
    """Common hashes in ascending order of frequency, to be looked up in sets."""

    def __init__(self, hashes: np.ndarray):
        self.rank = np.argsort(hashes, kind="stable")
        self.sorted = hashes[self.rank]

    def ranks(self, hashes: np.ndarray) -> np.ndarray:
        """The place of each hash in the order, -1 for those that are not common."""
        if not self.sorted.size:
            return np.full(hashes.size, -1)
        at = np.minimum(np.searchsorted(self.sorted, hashes), self.sorted.size - 1)
        return np.where(self.sorted[at] == hashes, self.rank[at], -1)


def prefix(hashes: np.ndarray, similarity: Fraction, common: Common) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of a sorted set that are indexed, those not in ``common`` first, and whether they are in it."""
    n = hashes.size
    if n == 0:
        return hashes, np.zeros(0, bool)
    size = n - -(-similarity.numerator * n // similarity.denominator) + 1
    ranks = common.ranks(hashes)
    chosen = np.argsort(ranks, kind="stable")[:size]  # the rare ones all rank -1 and keep their order
    return hashes[chosen], ranks[chosen] >= 0


def forest(n: int, near) -> tuple[np.ndarray, np.ndarray]:
    """Spanning forest of ``n`` members; ``near(v, left)`` tells which of ``left`` link to ``v``."""
    left, ends = np.arange(n), ([], [])
    while left.size:
        wave, left = [left[0]], left[1:]
        while wave and left.size:
            v = wave.pop()
            hit = near(v, left)
            got, left = left[hit], left[~hit]
            ends[0].append(np.full(got.size, v))
            ends[1].append(got)
            wave.extend(got)
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *ends[0]]), np.concatenate([none, *ends[1]])


def _may(a: np.ndarray, b: np.ndarray, s: Fraction) -> np.ndarray:
    """Whether sets of these sizes can reach the similarity."""
    return np.minimum(a, b) * s.denominator >= np.maximum(a, b) * s.numerator


def similar(flat: np.ndarray, sizes: np.ndarray, s: Fraction):
    """``near`` for :func:`forest` on sets that lie one after the other in ``flat``."""

    n, (_, ids, times) = sizes.size, np.unique(flat, return_inverse=True, return_counts=True)
    order = np.argsort(ids, kind="stable")
    order = order[times[ids[order]] > 1]  # the others are in one set only
    ids, owner, shared = ids[order], np.repeat(np.arange(n), sizes)[order], np.zeros((n, n))
    at = 0
    while at < ids.size:  # so many hashes at once that the matrix stays small
        end = int(np.searchsorted(ids, ids[at] + 4096))
        present = np.zeros((n, 4096), np.float32)
        present[owner[at:end], ids[at:end] - ids[at]] = 1
        shared += present @ present.T
        at = end
    shared = shared.astype(np.int64) + np.diag(sizes - shared.diagonal().astype(np.int64))
    close = shared * s.denominator >= (sizes[:, None] + sizes[None] - shared) * s.numerator
    return lambda v, left: close[v, left]


def _runs(batches, of):
    """``of(rows)`` for the rows of each run of equal keys in the first column, batches being sorted by it."""
    held = None
    for batch in batches:
        rows = pa.Table.from_batches([batch])
        if held is not None:
            rows = pa.concat_tables([held, rows])
        if not rows.num_rows:
            continue
        keys = rows.column(0).to_numpy()
        cut = int(np.searchsorted(keys, keys[-1]))  # the last run may go on in the next batch
        if cut:
            yield from of(rows.slice(0, cut), keys[:cut])
        held = rows.slice(cut)
    if held is not None and held.num_rows:
        yield from of(held, held.column(0).to_numpy())


def _pairs(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    pairs = np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1)
    pairs = pairs[pairs[:, 0] != pairs[:, 1]]
    pairs = np.unique(pairs, axis=0) if len(pairs) else pairs
    return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(pairs[:, c])) for c in (0, 1)], names=["i", "j"])


def _heads(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    heads = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    return heads, np.diff(np.r_[heads, keys.size])


def _in_blocks(rows: DataFrame, key: str, sizes: DataFrame, block: int, small: bool = False) -> DataFrame:
    """``rows`` with ``task``: a key's own, or one for each pair of blocks of a key in ``sizes(key, n)`` (``small``: at most COMMON of them) with over ``block`` rows."""
    many = sizes.where(F.col("n") > block).select(key, F.ceil(F.col("n") / block).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("fp", F.lit(7)), F.col("blocks")).cast("int")
    joined = rows.join(F.broadcast(many) if small else many, key, "left").withColumn("own", F.when(F.col("blocks").isNotNull(), own))
    spread = joined.withColumn("other", F.explode(F.when(F.col("blocks").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))))
    named = F.when(F.col("blocks").isNull(), F.col(key)).otherwise(F.xxhash64(F.col(key), F.least("own", "other"), F.greatest("own", "other")))
    return spread.withColumn("task", named)


def _sets(docs: DataFrame, shape, columns: str, make) -> DataFrame:
    """``make(ids, sets)`` over Arrow batches of ``docs(row, data)``."""

    def run(batches):
        for batch in batches:
            # A few texts at a time: they may be long.
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                yield make(part, [shape.set_of(x or b"") for x in part.column(1).to_pylist()])

    return docs.mapInArrow(trimmed(run), columns)


def common_of(docs: DataFrame, shape) -> Common:
    """The common shingles of ``docs(data)``, copies of a text counting once."""
    some = docs.select(F.xxhash64("data", F.lit(3)).alias("row"), "data").where(F.pmod("row", F.lit(SAMPLE)) == 0).dropDuplicates(["row"])
    seen = _sets(some, shape, "token long", lambda _, sets: pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.zeros(0, np.uint64), *sets]).view(np.int64))], names=["token"]))
    often = seen.groupBy("token").count().where("count > 3").orderBy(F.desc("count"), "token").limit(COMMON).collect()  # at most COMMON rows
    return Common(np.array([r.token for r in reversed(often)], np.int64).view(np.uint64))


#: What a set's row in :func:`candidates` needs besides its name and fingerprint, and the type of each.
INDEXED = {"n": "bigint", "tokens": "array<bigint>", "rare": "int"}


def indexed(sets: list[np.ndarray], shape, common: Common) -> list[pa.Array]:
    """The columns of :data:`INDEXED` for ``sets``: sizes, indexed hashes, and how many of these come before the common ones."""
    s = Fraction(shape.similarity).limit_denominator(1000)
    found = [prefix(x, s, common) for x in sets]
    ends = np.cumsum([0, *(p.size for p, _ in found)])
    tokens = np.concatenate([np.zeros(0, np.uint64), *(p for p, _ in found)]).view(np.int64)
    rare = pa.array([int((~often).sum()) for _, often in found], pa.int32())
    return [pa.array([x.size for x in sets], pa.int64()), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(tokens)), rare]


def rare_lists(sets: DataFrame) -> DataFrame:
    """``(list, id)``: the lists of hashes before the common ones that hold several of ``sets(id, tokens, rare)``, lists of the same sets once a bucket.

    Nearly all lists hold one set, and are left out before anything is sent with a set.
    What is sent of a hash is 32 bits of it within its bucket, and its set's number within
    its batch, 6 bytes in all; hashes that agree in these share a list, so nothing is lost.
    """
    partitions = int(sets.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    buckets = max(partitions, (sets.agg(F.sum("rare")).head()[0] or 0) // PER_BUCKET)

    def dealt(batches):
        for batch in batches:
            group = batch.column(0).to_numpy() >> 15
            cuts = np.r_[0, np.flatnonzero(group[1:] != group[:-1]) + 1, group.size]
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                if a == b:
                    continue
                part = batch.slice(a, b - a)
                ids, rare, tokens = part.column(0).to_numpy(), part.column(2).to_numpy(), part.column(1)
                sizes, flat = tokens.value_lengths().to_numpy(), tokens.flatten().to_numpy().view(np.uint64)
                owner = np.repeat(np.arange(sizes.size), sizes)
                first = np.arange(flat.size) - np.repeat(np.cumsum(sizes) - sizes, sizes) < rare[owner]
                flat, owner = flat[first], owner[first]
                # Sets are indexed by their smallest hashes, so the low bits are mixed.
                bucket = ((flat & np.uint64(0xFFFFFFFF)) % np.uint64(buckets)).astype(np.int32)
                order = np.argsort(bucket, kind="stable")
                flat, owner, bucket = flat[order], owner[order], bucket[order]
                if not flat.size:
                    continue
                heads, _ = _heads(bucket)
                ends = pa.array(np.r_[heads, flat.size].astype(np.int32))
                lists = pa.ListArray.from_arrays(ends, pa.array(low_bits(flat, buckets)))
                numbers = pa.ListArray.from_arrays(ends, pa.array((ids[owner] & 0x7FFF).astype(np.int16)))
                yield pa.RecordBatch.from_arrays([pa.array(bucket[heads]), pa.array(np.full(heads.size, group[a])), numbers, lists], names=["bucket", "base", "numbers", "lists"])

    def several(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        rows = pa.Table.from_batches(held).combine_chunks()
        numbers, lists = (rows.column(c).combine_chunks() for c in ("numbers", "lists"))
        ids = (np.repeat(rows.column("base").to_numpy(), numbers.value_lengths().to_numpy()) << 15) + numbers.flatten().to_numpy()
        keys = (np.repeat(rows.column("bucket").to_numpy().astype(np.int64), lists.value_lengths().to_numpy()) << 32) + lists.flatten().to_numpy().view(np.uint32)
        order = np.lexsort((ids, keys))
        ids, keys = ids[order], keys[order]
        heads, sizes = _heads(keys)
        many = np.repeat(sizes > 1, sizes)
        ids, sizes = ids[many], sizes[sizes > 1]
        if not ids.size:
            return
        heads = np.cumsum(sizes) - sizes
        # A list's name is a hash of its sets.
        x = ids.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
        names = np.add.reduceat(x ^ (x >> np.uint64(29)), heads)
        _, kept = np.unique(names, return_index=True)
        chosen = np.zeros(names.size, bool)
        chosen[kept] = True
        member = np.repeat(chosen, sizes)
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(names, sizes)[member].view(np.int64)), pa.array(ids[member])], names=["list", "id"])

    sent = sets.select("id", "tokens", "rare").mapInArrow(dealt, "bucket int, base long, numbers array<smallint>, lists array<int>")
    return sent.repartitionById(buckets, "bucket").mapInArrow(trimmed(several), "list long, id long")


def low_bits(hashes: np.ndarray, buckets: int) -> np.ndarray:
    """32 bits of each hash that its bucket does not fix."""
    return (((hashes & np.uint64(0xFFFFFFFF)) // np.uint64(buckets)) ^ (hashes >> np.uint64(32))).astype(np.uint32).view(np.int32)


def candidates(sets: DataFrame, shape, block: int) -> DataFrame:
    """``(i, j)``, names of sets: enough to connect every class of candidates among ``sets(id, fp, f0, ..., n, tokens, rare)``, each set once, ids being longs of their own."""
    s = Fraction(shape.similarity).limit_denominator(1000)
    about = ["fp", "n", *shape.columns]
    often = sets.where(F.size("tokens") > F.col("rare")).select(*about, F.explode(F.expr("slice(tokens, rare + 1, size(tokens))")).alias("list")).select("list", *about)
    rare = rare_lists(sets).join(sets.select("id", *about), "id").dropDuplicates(["list", "id"]).select("list", *about)

    def links(rows, keys):
        heads, sizes = _heads(keys)
        names, n = rows.column(1).to_numpy(), rows.column(2).to_numpy()
        fps = np.stack([rows.column(3 + c).to_numpy().view(np.uint64) for c in range(shape.parts)], axis=1)
        close = lambda a, b: (np.bitwise_count(fps[a] ^ fps[b]).sum(axis=-1, dtype=np.int64) <= LOOSE) & _may(n[a], n[b], s)
        two = heads[sizes == 2]
        two = two[close(two, two + 1)]
        ends = ([names[two]], [names[two + 1]])
        for at, size in zip(heads[sizes > 2].tolist(), sizes[sizes > 2].tolist(), strict=True):
            a, b = forest(size, lambda v, left, at=at: close(at + v, at + left))
            ends[0].append(names[at + a])
            ends[1].append(names[at + b])
        yield _pairs(np.concatenate(ends[0]), np.concatenate(ends[1]))

    # Only lists of common shingles can be long, and these are at most COMMON.
    sizes = often.groupBy("list").agg(F.count("*").alias("n"))
    index_ = _in_blocks(often, "list", sizes, block, small=True).select("task", *about).unionByName(rare.withColumnRenamed("list", "task"))
    partitions = int(sets.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sorted_ = index_.repartition(partitions, "task").sortWithinPartitions("task", "fp")
    return sorted_.mapInArrow(trimmed(lambda batches: _runs(batches, links)), "i long, j long").distinct()


def exact_links(docs: DataFrame, members: DataFrame, shape, repeated: bool = False, block: int = 128) -> DataFrame:
    """``(i, j)``, names of sets of that similarity, enough to connect every component: all within a class of ``members(row, fp, class)`` are compared.

    ``docs(row, data)`` has the texts, of which those of members are taken where they
    are read: only sets are sent.  ``repeated`` says that a row may be there twice.
    """
    s = Fraction(shape.similarity).limit_denominator(1000)
    passes = Sieve(members, "row").passes()

    def make(batches):
        for batch in batches:
            batch = batch.filter(pa.array(passes(batch.column(0).to_numpy())))
            # A few texts at a time: they may be long.
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                sets = [shape.set_of(x or b"") for x in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([name_of_set(x) for x in sets], pa.int64()), pa.array([x.tobytes() for x in sets], pa.binary())], names=["row", "fp", "tokens"])

    sets = docs.select("row", "data").mapInArrow(trimmed(make), "row long, fp long, tokens binary")
    sets = sets.dropDuplicates(["row", "fp"]) if repeated else sets
    sizes = members.groupBy("class").agg(F.count("*").alias("n"))
    places = _in_blocks(members, "class", sizes, block).groupBy("row", "fp").agg(F.collect_list("task").alias("tasks"))
    tasks = sets.join(places, ["row", "fp"]).select(F.explode("tasks").alias("task"), "fp", "tokens")

    def links(rows, keys):
        names, heads_sizes = rows.column(1).to_numpy(), _heads(keys)
        tokens = rows.column(2).to_pylist()
        for at, count in zip(*(x.tolist() for x in heads_sizes), strict=True):
            if count < 2:
                continue
            each = [np.frombuffer(x, np.uint64) for x in tokens[at : at + count]]
            n = np.array([x.size for x in each], np.int64)
            a, b = forest(count, similar(np.concatenate(each), n, s))
            yield _pairs(names[at + a], names[at + b])

    partitions = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sorted_ = tasks.repartition(partitions, "task").sortWithinPartitions("task", "fp")
    return sorted_.mapInArrow(trimmed(lambda batches: _runs(batches, links)), "i long, j long").distinct()
