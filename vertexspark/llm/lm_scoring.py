"""Language-model scores from quantised n-gram counts in a Bloom filter.

Counts are kept on a log scale: an n-gram seen c times is stored with every
level from 1 to 1 + floor(log2 c), and its count is read back by probing level
after level until one is absent.  The filter grows with the training tokens, of which
n-grams and levels together can be no more than the order times as many, and is built
in segments by the executors.  Up to ``MAX_BITS`` it is broadcast; a larger one stays a table
of segments, and packed probes travel to their segments and back.  Both ways give the same
scores.  The probability of a token given its history mixes the n-gram's share with that of
the next shorter history.

Beside the model stands an exact unigram score.  Tokens that make up more than
one part in ``HOT_SHARE`` of the training tokens are known to every worker (there
can be no more than ``HOT_SHARE`` of them); the others are looked up by a join.

Tokens are compared by 64-bit hashes.

Defined results: a null text is empty and has the end token alone; texts of any
length are read whole; repeated rows are scored alike, each on its own; with no
training rows every count is 0; an empty table gives an empty result; extra
columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.core.lineage import materialise
from vertexspark.llm.common import bucket, numbered_words, runs

ORDER = 2
HOT_SHARE = 400_000
MAX_BITS = 3 << 28  # 96 MB: bound of what is broadcast; a larger filter stays in parts
BITS_PER_TOKEN = 6  # about eight a distinct n-gram and level of common texts; n-grams can never be more than the order times the tokens
BITS_SET = 4
SEGMENT_TOKENS = 1_000_000
PULL = 4.0  # weight of the shorter history
_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = (x ^ (x >> np.uint64(31))) * _M1
    x = (x ^ (x >> np.uint64(29))) * _M2
    return x ^ (x >> np.uint64(32))


END = 0x2D06800538D394C2  # hash of the empty word, which stands for the end of a text


def chain(history: np.ndarray, token: np.ndarray, n: int) -> np.ndarray:
    """Hash of an n-gram from that of its history and its last token."""
    return mix(history * _M2 + mix(token + np.uint64(n)))


def tokenised(texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of an Arrow array of texts: numbers of all tokens, an end (0) after each text; where texts start; hashes by number."""
    import pyarrow as pa
    import pyarrow.compute as pc
    from xxhash import xxh3_64_intdigest

    numbers, sizes, distinct = numbered_words(pc.ascii_lower(texts), "ascii_split_whitespace")
    stops = np.cumsum(sizes + 1)
    row = np.zeros(len(numbers) + len(sizes), np.int32)
    inner = np.ones(len(row), bool)
    inner[stops - 1] = False
    row[inner] = numbers + 1
    words = distinct.cast(pa.binary()).to_numpy(zero_copy_only=False)  # each is hashed once
    hashes = np.fromiter(map(xxh3_64_intdigest, words), np.uint64, len(words))
    return row, stops - sizes - 1, np.concatenate([np.array([END], np.uint64), hashes])


class Filter:
    """Membership of (n-gram, level) pairs; all bits of a pair lie in one 64-bit word."""

    def __init__(self, words: np.ndarray):
        self.words = words

    @staticmethod
    def place(key: np.ndarray, level: int, n_words: int) -> tuple[np.ndarray, np.ndarray]:
        h = mix(key + np.uint64(level * int(_M1) % (1 << 64)))
        bits = np.zeros_like(h)
        for k in range(BITS_SET):
            bits |= np.uint64(1) << ((h >> np.uint64(6 * k)) & np.uint64(63))
        return ((h >> np.uint64(32)) * np.uint64(n_words)) >> np.uint64(32), bits

    @staticmethod
    def level(counts: np.ndarray) -> np.ndarray:
        return np.frexp(counts.astype(float))[1]  # 1 + floor(log2 c)

    def count(self, keys: np.ndarray, seg: Segments) -> np.ndarray:
        """Counts read back from the whole filter."""
        return read_back(self.words, keys, *seg.span(keys), seg.levels)


def read_back(words: np.ndarray, keys: np.ndarray, first: np.ndarray, size: int, levels: int) -> np.ndarray:
    """The middle of the range that the highest stored level of each key stands for.

    No n-gram has a level above ``levels``, so probing ends however full the filter is.
    """
    top = np.zeros(len(keys), np.int16)
    live = np.arange(len(keys))
    for level in range(1, levels + 1):
        word, bits = Filter.place(keys[live], level, size)
        live = live[(words[first[live] + word.astype(np.int64)] & bits) == bits]
        if not live.size:
            break
        top[live] = level
    low = np.exp2(top - 1.0)
    return np.where(top == 0, 0.0, (low + 2 * low - 1) / 2)


class Segments:
    """A filter of ``segments`` parts of ``words`` 64-bit words; an n-gram lies in one part."""

    def __init__(self, tokens: int):
        bits = max(1 << 20, BITS_PER_TOKEN * tokens)
        self.segments = max(128, -(-tokens // SEGMENT_TOKENS))
        self.words = max(1, -(-bits // 64 // self.segments))
        self.levels = max(1, int(tokens).bit_length())  # of a count of all tokens
        self.bits = 64 * self.words * self.segments

    def of(self, keys: np.ndarray) -> np.ndarray:
        return (((keys >> np.uint64(32)) * np.uint64(self.segments)) >> np.uint64(32)).astype(np.int64)

    def span(self, keys: np.ndarray) -> tuple[np.ndarray, int]:
        return self.of(keys) * self.words, self.words


def ngrams(tokens: np.ndarray, starts: np.ndarray, order: int) -> list[np.ndarray]:
    """Hashes of the n-grams that end at each token, n = 1 to ``order``; texts begin after an end."""
    out = [mix(tokens + np.uint64(1))]
    before = np.roll(tokens, 1)
    before[starts] = END
    history = mix(before + np.uint64(1))
    for n in range(2, order + 1):
        out.append(chain(history, tokens, n))
        history = np.roll(out[-1], 1)
        history[starts] = mix(np.array([END + 1], np.uint64))[0]
    return out


class Model:
    """What scoring needs, of bounded size; ``filter`` is None where the filter stays in ``parts`` (segment, bits)."""

    def __init__(self, words: np.ndarray | None, seg: Segments, hot: np.ndarray, hot_counts: np.ndarray, tokens: int, types: int, order: int, ends: int):
        self.filter, self.seg, self.hot, self.hot_counts = Filter(words) if words is not None else None, seg, hot, hot_counts
        self.tokens, self.types, self.order, self.ends = tokens, types, order, ends

    def base(self, counts: np.ndarray) -> np.ndarray:
        return np.log10((counts + 0.5) / (self.tokens + 0.5 * (self.types + 1)))

    def exact(self, hashes: np.ndarray) -> np.ndarray:
        """Exact counts, -1 for tokens that are not among the frequent."""
        out = np.full(len(hashes), -1, np.int64)
        if len(self.hot):
            at = np.minimum(np.searchsorted(self.hot, hashes), len(self.hot) - 1)
            found = self.hot[at] == hashes
            out[found] = self.hot_counts[at[found]]
        return out

    def describe(self, hashes: np.ndarray) -> list[np.ndarray]:
        """Hash, exact count, and count for the model (0 where it has to be asked for)."""
        exact = self.exact(hashes)
        rough = np.where(exact >= 0, exact, 0).astype(float)
        if self.filter is not None:
            rough[exact < 0] = self.filter.count(mix(hashes[exact < 0] + np.uint64(1)), self.seg)
        return [hashes, exact, rough]

    def log10(self, hashes: np.ndarray, counts: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """log10 probability of every token given those before it in its text."""
        grams = ngrams(hashes, starts, self.order)
        return self.mixed(counts, [self.filter.count(g, self.seg) for g in grams[1:]], starts)

    def mixed(self, counts: np.ndarray, longer: list[np.ndarray], starts: np.ndarray) -> np.ndarray:
        """The same from the counts of the tokens and of the n-grams that end at them, n = 2, 3, ..."""
        p = (counts + 0.5) / (self.tokens + 0.5 * (self.types + 1))
        seen = counts
        for now in longer:
            history = np.roll(seen, 1)
            history[starts] = self.ends
            p = (np.minimum(now, np.maximum(history, 1)) + PULL * p) / (np.maximum(history, now) + PULL)
            seen = now
        return np.log10(p)


def fit(train: DataFrame, text: str = "text", order: int = ORDER, max_bits: int = MAX_BITS) -> tuple[Model, DataFrame, DataFrame | None]:
    """The model, the exact token counts (h, c) as a written table, and the filter's parts if it is too large to send."""
    import pyarrow as pa

    spark = train.sparkSession
    rows = train.select(F.col(text).alias("text"))

    def unigrams(batches):
        for batch in batches:
            made = []
            for begin, n in runs(batch.column(0), 1 << 21):
                row, _, hashes = tokenised(batch.column(0).slice(begin, n))
                made.append((hashes, np.bincount(row, minlength=len(hashes))))
            if made:
                h, c = (np.concatenate(x) for x in zip(*made, strict=True))
                by = np.argsort(h)
                h, c = h[by], c[by]
                new = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
                yield pa.RecordBatch.from_arrays([pa.array(h[new].view(np.int64)), pa.array(np.add.reduceat(c, new), pa.int64())], names=["h", "c"])

    counts = materialise(rows.mapInArrow(unigrams, "h long, c long").groupBy("h").agg(F.sum("c").alias("c")).where("c > 0"), "tokens")
    tokens, types = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    hot = counts.where(F.col("c") * HOT_SHARE > tokens).toPandas()  # fewer than HOT_SHARE rows
    hashes = hot["h"].to_numpy(np.int64).view(np.uint64)
    by = np.argsort(hashes)
    hashes, hot_counts = hashes[by], hot["c"].to_numpy(np.int64)[by]
    seg = Segments(tokens)
    ends = counts.where(F.col("h") == F.lit(END)).agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]

    def packed(keys: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
        """By segment: keys, most counts as one byte each, and the large ones by place."""
        where = seg.of(keys)
        by = np.argsort(where, kind="stable")
        keys, n, where = keys[by], n[by].astype(np.int64), where[by]
        cuts = np.flatnonzero(np.diff(where, prepend=-1))
        stops = np.append(cuts[1:], len(where))
        small = np.minimum(n, 255).astype(np.uint8)
        large = [b"".join(np.array([[k, n[a + k]]], np.int64).tobytes() for k in np.flatnonzero(small[a:b] == 255)) for a, b in zip(cuts, stops, strict=True)]
        parts = [[x[a:b].tobytes() for a, b in zip(cuts, stops, strict=True)] for x in (keys, small)]
        return pa.RecordBatch.from_arrays([pa.array(where[cuts]), *[pa.array(x, pa.binary()) for x in (*parts, large)]], names=["segment", "keys", "n", "large"])

    def single(batches):
        for batch in batches:
            h = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            if len(h):
                yield packed(mix(h + np.uint64(1)), batch.column(1).to_numpy(zero_copy_only=False))

    def longer(batches):
        for batch in batches:
            for begin, n in runs(batch.column(0), 1 << 21):
                row, starts, hashes = tokenised(batch.column(0).slice(begin, n))
                grams = ngrams(hashes[row], starts, order)
                yield packed(*np.unique(np.concatenate(grams[1:]), return_counts=True))

    def build(key, table):
        keys = np.concatenate([np.frombuffer(x.as_buffer(), np.uint64) for x in table.column("keys")])
        n = np.concatenate([np.frombuffer(x.as_buffer(), np.uint8) for x in table.column("n")]).astype(np.int64)
        at = 0
        for x, own in zip(table.column("large"), table.column("n"), strict=True):
            places = np.frombuffer(x.as_buffer(), np.int64).reshape(-1, 2)
            n[at + places[:, 0]] = places[:, 1]
            at += len(own.as_buffer())
        by = np.argsort(keys, kind="stable")
        keys, n = keys[by], n[by]
        new = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        keys, levels = keys[new], Filter.level(np.add.reduceat(n, new))
        out = np.zeros(seg.words, np.uint64)
        for level in range(1, int(levels.max()) + 1):
            word, bits = Filter.place(keys[levels >= level], level, seg.words)
            np.bitwise_or.at(out, word.astype(np.int64), bits)
        return pa.table({"segment": pa.array([key[0].as_py()], pa.int64()), "bits": pa.array([out.tobytes()], pa.binary())})

    kind = "segment long, keys binary, n binary, large binary"
    dealt = counts.mapInArrow(single, kind)
    if order > 1:
        dealt = dealt.union(rows.mapInArrow(longer, kind))
    built = dealt.groupBy("segment").applyInArrow(build, "segment long, bits binary")
    if seg.bits > max_bits:
        return Model(None, seg, hashes, hot_counts, tokens, types, order, ends), counts, materialise(built, "parts")
    words = np.zeros(seg.segments * seg.words, np.uint64)
    for segment, bits in built.toLocalIterator():  # together the filter, at most max_bits
        words[segment * seg.words : (segment + 1) * seg.words] = np.frombuffer(bits, np.uint64)
    return Model(words, seg, hashes, hot_counts, tokens, types, order, ends), counts, None


def _measured(m: Model, rough: np.ndarray, longer: list[np.ndarray], hashes: np.ndarray, exact: np.ndarray, starts: np.ndarray) -> list:
    """n_tokens, _known, _base and score of some texts, and hashes and times of their rare tokens."""
    logs = np.add.reduceat(m.mixed(rough, longer, starts), starts)
    own = exact >= 0
    base = np.add.reduceat(np.where(own, m.base(np.maximum(exact, 0)), 0.0), starts)
    known = np.add.reduceat((own & (exact > 0)).astype(np.int64), starts)
    rare, times = [], []
    stops = np.append(starts[1:], len(hashes))
    for start, stop in zip(starts, stops, strict=True):
        h, c = np.unique(hashes[start:stop][~own[start:stop]], return_counts=True)
        rare.append(h.view(np.int64))
        times.append(c)
    return [(stops - starts).tolist(), known.tolist(), base.tolist(), logs.tolist(), rare, times]


def _batch(kept: list, made: list, names: list[str]):
    import pyarrow as pa

    offsets = pa.array(np.cumsum([0, *map(len, made[4])]), pa.int32())
    lists = [pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(x) if x else np.zeros(0, np.int64), pa.int64())) for x in made[4:]]
    return pa.RecordBatch.from_arrays([*kept, pa.array(made[0], pa.int64()), pa.array(made[1], pa.int64()), pa.array(made[2], pa.float64()), pa.array(made[3], pa.float64()), *lists], names=names)


def _by_broadcast(rows: DataFrame, model: Model, fields: list) -> DataFrame:
    """Partial scores where every worker has the whole filter."""
    sent = rows.sparkSession.sparkContext.broadcast(model)
    names, last = [f.name for f in fields], len(rows.columns) - 1

    def run(batches):
        m = sent.value
        for batch in batches:
            made: list[list] = [[] for _ in range(6)]
            for begin, n in runs(batch.column(last)):
                row, starts, found = tokenised(batch.column(last).slice(begin, n))
                hashes, exact, rough = (x[row] for x in m.describe(found))
                longer = [m.filter.count(g, m.seg) for g in ngrams(hashes, starts, m.order)[1:]]
                for whole, some in zip(made, _measured(m, rough, longer, hashes, exact, starts), strict=True):
                    whole.extend(some)
            yield _batch(batch.columns[:last], made, names)

    return rows.mapInArrow(run, T.StructType(fields))


def _by_parts(rows: DataFrame, model: Model, parts: DataFrame, fields: list) -> DataFrame:
    """Partial scores where the filter stays in parts: the distinct probes of a slice of texts travel, packed, to
    their segments, and the counts back to what is kept of the slice (the numbers of its tokens)."""
    import pyarrow as pa

    sent = rows.sparkSession.sparkContext.broadcast(model)  # frequent tokens only: fewer than HOT_SHARE
    names, last = [f.name for f in fields], len(rows.columns) - 1
    kept_schema = T.StructType(fields[:last])

    def ask(batches):
        m = sent.value
        for batch in batches:
            for begin, size in runs(batch.column(last)):
                row, starts, found = tokenised(batch.column(last).slice(begin, size))
                hashes, exact = found[row], m.exact(found)[row]
                grams = ngrams(hashes, starts, m.order)
                wanted, back = np.unique(np.concatenate([grams[0][exact < 0], *grams[1:]]), return_inverse=True)
                own = batch.slice(begin, size).select(list(range(last)))
                base = own.column(last - 1)[0].as_py()
                tokens, number = np.unique(hashes, return_inverse=True)
                facts = pa.table([pa.array([x.astype(d).tobytes()], pa.binary()) for x, d in ((starts, np.int64), (tokens, np.uint64), (number, np.int32), (back, np.int32))], names=["starts", "tokens", "number", "back"])
                sink = pa.BufferOutputStream()
                for t in (pa.Table.from_batches([own]), facts):
                    with pa.ipc.new_stream(sink, t.schema) as w:
                        w.write_table(t)
                where = m.seg.of(wanted)
                by = np.argsort(where, kind="stable")
                cuts = np.flatnonzero(np.diff(where[by], prepend=-1))
                stops = np.append(cuts[1:], len(by))
                segs = [*where[by][cuts].tolist(), int(base % m.seg.segments)]
                n = len(segs)
                keys = [wanted[by[a:b]].tobytes() for a, b in zip(cuts, stops, strict=True)]
                places = [by[a:b].astype(np.int32).tobytes() for a, b in zip(cuts, stops, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(segs, pa.int64()), pa.array([base] * n, pa.int64()), pa.array([*keys, b""], pa.binary()), pa.array([*places, b""], pa.binary()), pa.array([None] * (n - 1) + [sink.getvalue().to_pybytes()], pa.binary())], names=["segment", "base", "keys", "places", "facts"])

    def answer(asked: pa.Table, part: pa.Table) -> pa.Table:
        m = sent.value
        words = np.frombuffer(part.column("bits")[0].as_buffer(), np.uint64) if len(part) else np.zeros(m.seg.words, np.uint64)
        out = []
        for x in asked.column("keys"):
            keys = np.frombuffer(x.as_buffer(), np.uint64)
            out.append(read_back(words, keys, np.zeros(len(keys), np.int64), m.seg.words, m.seg.levels).tobytes())
        return pa.table([asked.column("base"), asked.column("places"), pa.array(out, pa.binary()), asked.column("facts")], names=["base", "places", "counts", "facts"])

    def finish(key, table):
        m = sent.value
        raw = next(x for x in table.column("facts").to_pylist() if x is not None)
        source = pa.BufferReader(raw)
        own, facts = pa.ipc.open_stream(source).read_all(), pa.ipc.open_stream(source).read_all()
        starts, tokens, number, back = (np.frombuffer(facts.column(c)[0].as_buffer(), d) for c, d in (("starts", np.int64), ("tokens", np.uint64), ("number", np.int32), ("back", np.int32)))
        counts = np.zeros(int(back.max()) + 1 if len(back) else 0)
        for at, c in zip(table.column("places"), table.column("counts"), strict=True):
            counts[np.frombuffer(at.as_buffer(), np.int32)] = np.frombuffer(c.as_buffer(), float)
        hashes = tokens[number]
        exact = m.exact(tokens)[number]
        got = counts[back]
        rough = np.where(exact >= 0, exact, 0).astype(float)
        asked = int((exact < 0).sum())
        rough[exact < 0] = got[:asked]
        n = len(hashes)
        longer = [got[asked + k * n : asked + (k + 1) * n] for k in range(m.order - 1)]
        made = _measured(m, rough, longer, hashes, exact, starts)
        return pa.Table.from_batches([_batch([c.combine_chunks() for c in own.columns], made, names)])

    dealt = rows.mapInArrow(ask, "segment long, base long, keys binary, places binary, facts binary")
    met = dealt.groupBy("segment").cogroup(parts.groupBy("segment")).applyInArrow(answer, "base long, places binary, counts binary, facts binary")
    return met.groupBy("base").applyInArrow(finish, T.StructType([*kept_schema.fields, *fields[last:]]))


def score(docs: DataFrame, model: Model, counts: DataFrame, parts: DataFrame | None = None, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns with n_tokens, n_known, train_tokens, base_score and score."""
    own = [f"_k{i}" for i in range(len(keep))]  # the kept columns may have any names
    rows = docs.select(*[F.col(f"`{c}`").alias(k) for c, k in zip(keep, own, strict=True)], F.monotonically_increasing_id().alias("_rid"), F.col(f"`{text}`").alias("_text"))
    fields = [*(rows.schema[c] for c in (*own, "_rid")), T.StructField("n_tokens", T.LongType()), T.StructField("_known", T.LongType()), T.StructField("_base", T.DoubleType()), T.StructField("score", T.DoubleType()), T.StructField("_h", T.ArrayType(T.LongType())), T.StructField("_n", T.ArrayType(T.LongType()))]
    partly = materialise(_by_broadcast(rows, model, fields) if parts is None else _by_parts(rows, model, parts, fields), "scored")
    tokens, types = model.tokens, model.types
    log = F.log10((F.coalesce("c", F.lit(0)) + 0.5) / F.lit(tokens + 0.5 * (types + 1)))
    rare = partly.select("_rid", F.explode(F.arrays_zip("_h", "_n")).alias("x")).select("_rid", F.col("x._h").alias("h"), F.col("x._n").alias("n"))
    found = rare.join(counts, "h", "left").groupBy("_rid").agg(F.sum(F.col("n") * log).alias("_b"), F.sum(F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("_k"))
    out = partly.drop("_h", "_n").join(found, "_rid", "left")
    zero = F.lit(0)
    return out.select(*[F.col(k).alias(c) for c, k in zip(keep, own, strict=True)], "n_tokens", (F.col("_known") + F.coalesce("_k", zero)).cast("long").alias("n_known"), F.lit(tokens).cast("long").alias("train_tokens"), (F.col("_base") + F.coalesce("_b", zero)).alias("base_score"), "score")


def held_out(key: Column) -> Column:
    return bucket(key, 5) == 1


def op6(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model, counts, parts = fit(docs.where(~held_out(F.col("doc_id"))))
    return score(docs.withColumn("held_out", held_out(F.col("doc_id"))), model, counts, parts, keep=("doc_id", "held_out"))
