"""Best-fit packing with exact complements.

Only lengths matter to a packing, and there are at most ``capacity`` of them.  So
the plan is made on the histogram of lengths, whatever the number of documents:
first sequences filled exactly by two, three or four pieces are taken under
availability counts, gaps being looked up in an index of single, pair and triple
sums of lengths; what is left is packed best-fit, longest first, each into the
fullest open sequence that takes it.  Plans that fill exactly by fewer pieces, or
by none, are made as well, and the one with the fewest sequences is taken, so a
plan is never worse than best fit alone.  A plan is a list of runs: so many pieces
of one length, from this ordinal on, go to consecutive sequences at that offset.

Each piece then looks up the run that covers its ordinal among the pieces of its
length.  Ordinals come from salted groups and a prefix sum over their counts, so
that no length, however common, meets in one task.

Nulls and empty texts are the end id alone; repeated rows are packed each; an
empty table gives an empty result; columns other than the id and the text are
ignored.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spgraph.llm.common import trimmed
from spgraph.llm.tokens import word_encoder
from spgraph.storage import materialize


def cut_pieces(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """``(doc_id, piece, start, length, ids_crc32[, ids])``: whole documents, longer ones cut at multiples of ``capacity``."""
    kind = "piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    names = ["doc_id", *(x.split()[0] for x in kind.split(", "))]

    def run(batches):
        encoder, wide = word_encoder(tokenizer, end_id), 4 * capacity
        for batch in batches:
            own, columns = [], ([], [], [], [], [])
            for k, text in enumerate(batch.column(1).to_pylist()):
                ids = encoder.ids(text)
                for at in range(0, len(ids), wide):
                    part = ids[at : at + wide]
                    own.append(k)
                    for column, value in zip(columns, (at // wide, at // 4, len(part) // 4, zlib.crc32(part), part), strict=True):
                        column.append(value)
            types = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
            arrays = [pa.array(c, t) for c, t in zip(columns, types, strict=True)][: len(names) - 1]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(own, pa.int64())), *arrays], names=names)

    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(trimmed(run), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, {kind}")


class Sums:
    """An index of the sums that one, two or three available lengths make, each by its members.

    Built once for a histogram; counts are looked up when a combination is taken,
    so lengths that have run out only cost the look.
    """

    def __init__(self, lengths: np.ndarray, capacity: int):
        here = np.zeros(capacity + 1, bool)
        here[lengths[lengths <= capacity]] = True
        self.single = here
        low = np.arange(capacity + 1)
        #: For each sum, the smaller members of its pairs.
        self.pairs = [np.flatnonzero(here[: s // 2 + 1] & here[s - low[: s // 2 + 1]]) for s in range(capacity + 1)]
        self.has_pair = np.array([p.size > 0 for p in self.pairs])
        #: For each sum, the largest members of its triples, the longest first; the pair index has the other two.
        self.triples = []
        for s in range(capacity + 1):
            top = np.flatnonzero(here[: s + 1] & self.has_pair[s - low[: s + 1]])
            self.triples.append(top[3 * top >= s][::-1])


class Plan:
    """Runs ``(length, first ordinal, sequence, offset)`` that pack a histogram of lengths.

    ``arity`` is the largest number of pieces that fill a sequence exactly before
    the rest is packed best-fit; 1 packs best-fit alone.
    """

    def __init__(self, counts: dict[int, int], capacity: int, arity: int = 4, sums: Sums | None = None):
        if any(not 0 < n <= capacity for n in counts):
            raise ValueError("lengths must lie between 1 and the capacity")
        self.capacity, self.sequences, self.arity = capacity, 0, arity
        self.left = np.zeros(capacity + 1, np.int64)
        for n, c in counts.items():
            self.left[n] = c
        self.taken = np.zeros(capacity + 1, np.int64)
        self.runs: list[tuple[int, int, int, int]] = []
        if arity > 1:
            self.exact(sums or Sums(np.flatnonzero(self.left), capacity))
        self.best_fit()

    def take(self, length: int, times: int, sequence: int, offset: int) -> None:
        """``times`` pieces of ``length``, one in each of the sequences from ``sequence`` on."""
        self.runs.append((length, int(self.taken[length]), sequence, offset))
        self.taken[length] += times
        self.left[length] -= times

    def fill(self, lengths: tuple[int, ...]) -> bool:
        """Take a combination as often as the counts of its lengths allow."""
        need = defaultdict(int)
        for n in lengths:
            need[n] += 1
        times = min(int(self.left[n]) // c for n, c in need.items())
        if times < 1:
            return False
        offset = 0
        for n in lengths:
            self.take(n, times, self.sequences, offset)
            offset += n
        self.sequences += times
        return True

    def exact(self, sums: Sums) -> None:
        """Sequences filled exactly: all pairs over all lengths, then all triples, then all quadruples, the longest member first."""
        self.fill((self.capacity,))
        for arity in range(2, self.arity + 1):
            for n in np.flatnonzero(self.left)[::-1].tolist():
                gap = self.capacity - n
                if n * arity < self.capacity:
                    break  # the longest of so many is at least its share
                if self.left[n]:
                    (self.fill_single, self.fill_pairs, self.fill_triples)[arity - 2](n, gap, sums)

    def fill_single(self, n: int, gap: int, sums: Sums) -> None:
        if sums.single[gap]:
            self.fill((n, gap))

    def fill_pairs(self, n: int, gap: int, sums: Sums) -> None:
        small = sums.pairs[gap]
        small = small[(self.left[small] > 0) & (self.left[gap - small] > 0)]
        for a in small.tolist():
            if not self.left[n]:
                return
            if gap - a <= n:
                self.fill((n, gap - a, a))

    def fill_triples(self, n: int, gap: int, sums: Sums) -> None:
        most = sums.triples[gap]
        for a in most[(most <= n) & (self.left[most] > 0)].tolist():
            rest = gap - a
            small = sums.pairs[rest]
            small = small[(self.left[small] > 0) & (self.left[rest - small] > 0) & (rest - small <= a)]
            for b in small.tolist():
                if not self.left[n] or not self.left[a]:
                    break
                self.fill((n, a, rest - b, b))
            if not self.left[n]:
                return

    def best_fit(self) -> None:
        """The rest, longest first, into open sequences with the smallest gap that is large enough.

        Open sequences are kept as ranges with the same gap, so that equal steps
        are one step.
        """
        open_: dict[int, list[tuple[int, int]]] = defaultdict(list)
        gaps = np.zeros(self.capacity + 1, bool)
        for n in np.flatnonzero(self.left)[::-1].tolist():
            while self.left[n]:
                fits = np.flatnonzero(gaps[n:])
                if fits.size:
                    gap = int(fits[0]) + n
                    first, many = open_[gap].pop()
                    times = min(many, int(self.left[n]))
                    if times < many:
                        open_[gap].append((first + times, many - times))
                    gaps[gap] = bool(open_[gap])
                    rest = gap - n
                    self.take(n, times, first, self.capacity - gap)
                else:
                    # New sequences, each filled with as many of this length as it takes.
                    each = self.capacity // n
                    times, over = divmod(int(self.left[n]), each)
                    if times == 0:
                        times, each = 1, over
                    first = self.sequences
                    for k in range(each):
                        self.take(n, times, first, k * n)
                    self.sequences += times
                    rest = self.capacity - each * n
                    first, times = first, times
                if rest:
                    open_[rest].append((first, times))
                    gaps[rest] = True


def best_plan(counts: dict[int, int], capacity: int) -> Plan:
    """The plan with the fewest sequences among exact filling by up to four, three or two pieces before best fit, and best fit alone.

    Exact sequences waste nothing but take the short pieces that fill gaps later,
    so which is best depends on the histogram; on a tie the one that fills more
    sequences exactly.  None is tried after one that meets the bound of the words.
    """
    least = -(-sum(n * c for n, c in counts.items()) // capacity)
    best, sums = None, Sums(np.array(sorted(counts), np.int64), capacity)
    for arity in (4, 3, 2, 1):
        plan = Plan(counts, capacity, arity, sums)
        if best is None or plan.sequences < best.sequences:
            best = plan
        if best.sequences <= least:
            break
    return best


def pack(pieces: DataFrame, capacity: int = 4096, salts: int | None = None) -> DataFrame:
    """Adds ``sequence_id`` and ``offset`` to ``pieces`` (a table read alike each time, with ``doc_id``, ``piece`` and ``length``)."""
    spark = pieces.sparkSession
    columns = pieces.columns
    salts = salts or max(64, int(spark.conf.get("spark.sql.shuffle.partitions")))
    salted = pieces.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)).cast("int"))
    groups = materialize(salted.groupBy("length", "_salt").count(), "groups")  # at most capacity x salts rows
    counts = {r.length: r.n for r in groups.groupBy("length").agg(F.sum("count").alias("n")).collect()}  # at most capacity rows
    plan = best_plan(counts, capacity)
    runs = np.array(sorted(plan.runs) or np.zeros((0, 4)), np.int64).reshape(-1, 4)
    above = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    bases = groups.select("length", "_salt", F.coalesce(F.sum("count").over(above), F.lit(0)).alias("_base"))
    within = Window.partitionBy("length", "_salt").orderBy("doc_id", "piece", "ids_crc32")
    numbered = salted.withColumn("_rank", F.row_number().over(within) - 1)
    placed = numbered.join(bases, ["length", "_salt"]).select(*columns, (F.col("_base") + F.col("_rank")).alias("_ordinal"))
    shared = spark.sparkContext.broadcast(runs)  # the plan's size follows the capacity, not the data

    def run(batches):
        plan_runs = shared.value
        keys = plan_runs[:, 0] << 48 | plan_runs[:, 1]
        for batch in batches:
            ordinal = batch.column(batch.num_columns - 1).to_numpy(zero_copy_only=False)
            length = batch.column(columns.index("length")).to_numpy(zero_copy_only=False)
            at = np.searchsorted(keys, length << 48 | ordinal, "right") - 1
            sequence = plan_runs[at, 2] + (ordinal - plan_runs[at, 1])
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(sequence), pa.array(plan_runs[at, 3])], names=[*columns, "sequence_id", "offset"])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    return placed.mapInArrow(trimmed(run), f"{kinds}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 1) -> DataFrame:
    """``(doc_id, piece, start, length, ids_crc32, sequence_id, offset)`` for every piece of every document."""
    return pack(materialize(cut_pieces(docs, tokenizer, capacity, end_id), "pieces"), capacity)
