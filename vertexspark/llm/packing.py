"""Packing documents into sequences: exact complements first, best fit for the rest.

Pieces are packed by length alone, so the plan needs only how many pieces there
are of each length: at most ``capacity`` numbers, whatever the size of the
corpus.  The plan is a list of patterns (lengths that share a sequence) with
multiplicities.  Pieces get a rank among those of their length and find their
place in the plan by it.

Defined results: a null or empty text is the end mark alone; a text of any
length is cut, never dropped; repeated rows are packed as often as they occur;
an empty table gives an empty result; a null key is kept; extra columns are
ignored.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Mapping

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.core.lineage import materialise
from vertexspark.llm.token_ids import encoder

CAPACITY = 2048
END = b"\x00\x00\x00\x00"  # id 0 closes every document
ROWS_PER_RANK_GROUP = 100_000


class _Counts:
    """Available lengths, and an index from sums to the single lengths, pairs and triples that make them.

    Single lengths and pairs are listed by their sum, the longest first; a triple is
    the longest of its lengths and a pair from the list of what it leaves.  Entries are
    checked against the counts when they are consumed.
    """

    def __init__(self, counts: Mapping[int, int], capacity: int):
        self.n = np.zeros(capacity + 1, np.int64)
        for length, n in counts.items():
            self.n[length] += n
        own = np.flatnonzero(self.n[:capacity]).astype(np.int32)
        longer, shorter = (own[x] for x in np.tril_indices(len(own)))
        fits = longer + shorter < capacity
        longer, sums = longer[fits], (longer + shorter)[fits]
        by = np.lexsort((-longer, sums))
        self.longer = longer[by]
        self.start = np.searchsorted(sums[by], np.arange(capacity + 1))
        self.single = own[::-1]

    def _pair(self, total: int, above: int = 0) -> tuple[int, int] | None:
        """Lengths a >= b with a + b = total and a <= above (if given), the longest a first."""
        a = self.longer[self.start[total] : self.start[total + 1]]
        if above:
            a = a[np.searchsorted(-a, -above) :]
        b = total - a
        good = np.flatnonzero((self.n[a] > 0) & (self.n[b] > 0) & ((a != b) | (self.n[a] > 1)))
        return (int(a[good[0]]), int(b[good[0]])) if good.size else None

    def filling(self, gap: int) -> tuple[int, ...] | None:
        """One, two or three available lengths that sum to ``gap``."""
        if self.n[gap] > 0:
            return (gap,)
        if pair := self._pair(gap):
            return pair
        for a in self.single[np.searchsorted(-self.single, 2 - gap) :]:
            if 3 * a < gap:
                break
            if self.n[a] <= 0:
                continue
            self.n[a] -= 1
            pair = self._pair(gap - int(a), int(a))
            self.n[a] += 1
            if pair:
                return (int(a), *pair)
        return None

    def times(self, lengths: tuple[int, ...]) -> int:
        need = defaultdict(int)
        for x in lengths:
            need[x] += 1
        return min(int(self.n[x]) // k for x, k in need.items())

    def take(self, lengths: tuple[int, ...], times: int) -> None:
        for x in lengths:
            self.n[x] -= times


def plan(counts: Mapping[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """Patterns of lengths with their multiplicities; every counted piece is in exactly one.

    Each step uses up a length or a group of equal bins, so there are few
    patterns however many pieces there are.
    """
    have = _Counts(counts, capacity)
    patterns: list[tuple[tuple[int, ...], int]] = []
    if have.n[capacity]:
        patterns.append(((capacity,), int(have.n[capacity])))
        have.n[capacity] = 0
    for length in range(capacity - 1, 0, -1):
        while have.n[length] > 0:
            have.n[length] -= 1  # the one whose gap is to be filled
            found = have.filling(capacity - length)
            have.n[length] += 1
            if not found:
                break
            pattern = (length, *found)
            times = have.times(pattern)
            have.take(pattern, times)
            patterns.append((pattern, times))
    # best fit, longest first, on groups of equal bins
    bins: dict[int, list[tuple[tuple[int, ...], int]]] = defaultdict(list)
    there = np.zeros(capacity + 1, bool)

    def put(pattern: tuple[int, ...], times: int) -> None:
        gap = capacity - sum(pattern)
        bins[gap].append((pattern, times))
        there[gap] = True

    for length in range(capacity - 1, 0, -1):
        left = int(have.n[length])
        while left:
            fits = np.flatnonzero(there[length:])
            if fits.size:
                gap = length + int(fits[0])
                pattern, times = bins[gap].pop()
                there[gap] = bool(bins[gap])
                used = min(left, times)
                if used < times:
                    bins[gap].append((pattern, times - used))
                    there[gap] = True
                put((*pattern, length), used)
                left -= used
                continue
            each = capacity // length
            if left >= each:
                put((length,) * each, left // each)
            if left % each:
                put((length,) * (left % each), 1)
            left = 0
    return patterns + [x for group in bins.values() for x in group]


def placements(patterns: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, end rank, first sequence, offset) of every place in the plan."""
    used: dict[int, int] = defaultdict(int)
    rows, sequence = [], 0
    for pattern, times in patterns:
        offset = 0
        for length in pattern:
            rows.append((length, used[length], used[length] + times, sequence, offset))
            used[length] += times
            offset += length
        sequence += times
    return rows


def pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, key: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """``key``, piece, start, length and ids_crc32 (and ids) of every document.

    Only documents of more than ``capacity`` ids are cut; the first piece takes
    what is over whole pieces.
    """
    kind = docs.schema[key].dataType
    fields = [T.StructField(key, kind), T.StructField("piece", T.IntegerType()), T.StructField("start", T.LongType()), T.StructField("length", T.LongType()), T.StructField("ids_crc32", T.LongType())]
    if with_ids:
        fields.append(T.StructField("ids", T.ArrayType(T.LongType())))

    def cut(batches):
        import pyarrow as pa

        bpe = encoder(vocabulary)
        for batch in batches:
            at, piece, start, length, crc, ids = [], [], [], [], [], []
            for row, body in enumerate(batch.column(1)):
                raw = bpe.encode(body.as_py() or "") + END
                n = len(raw) // 4
                head = n if n <= capacity else n % capacity or capacity
                begin, end, k = 0, head, 0
                while begin < n:
                    part = raw[4 * begin : 4 * end]
                    at.append(row)
                    piece.append(k)
                    start.append(begin)
                    length.append(end - begin)
                    crc.append(zlib.crc32(part))
                    if with_ids:
                        ids.append(np.frombuffer(part, "<u4").astype(np.int64))
                    begin, end, k = end, end + capacity, k + 1
            columns = [batch.column(0).take(pa.array(at, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            if with_ids:
                columns.append(pa.array(ids, pa.list_(pa.int64())))
            yield pa.RecordBatch.from_arrays(columns, names=[f.name for f in fields])

    return docs.select(key, text).mapInArrow(cut, T.StructType(fields))


def pack(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, key: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """:func:`pieces` with sequence_id and offset."""
    spark = docs.sparkSession
    cut = materialise(pieces(docs, vocabulary, capacity, key, text, with_ids), "pieces")
    counts = {r["length"]: r["count"] for r in cut.groupBy("length").count().collect()}  # at most `capacity` rows
    places = spark.createDataFrame(placements(plan(counts, capacity)), "_length long, _lo long, _hi long, _sequence long, offset long")
    salts = max(64, -(-sum(counts.values()) // ROWS_PER_RANK_GROUP))
    cut = cut.withColumn("_salt", F.pmod(F.xxhash64(F.col(key).cast("string"), "piece", "ids_crc32"), F.lit(salts)))
    group = ["length", "_salt"]
    ahead = cut.groupBy(*group).agg(F.count("*").alias("_n"))
    ahead = ahead.withColumn("_ahead", F.sum("_n").over(Window.partitionBy("length").orderBy("_salt")) - F.col("_n")).drop("_n")
    ranked = cut.withColumn("_rank", F.row_number().over(Window.partitionBy(*group).orderBy(key, "piece", "ids_crc32")))
    ranked = ranked.join(ahead, group).withColumn("_rank", F.col("_rank") - 1 + F.col("_ahead")).drop("_ahead", "_salt")
    # the plan's size depends on the capacity alone
    placed = ranked.join(F.broadcast(places), (F.col("length") == F.col("_length")) & (F.col("_rank") >= F.col("_lo")) & (F.col("_rank") < F.col("_hi")))
    return placed.withColumn("sequence_id", F.col("_sequence") + F.col("_rank") - F.col("_lo")).drop("_length", "_lo", "_hi", "_sequence", "_rank")


def op3(spark, sf_dir: str) -> DataFrame:
    from vertexspark import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
