"""Repeated passages across documents by content-defined chunking.

A gear hash rolls over the bytes of a text; where its leading bits are zero at
the end of a word, a chunk ends.  Cuts depend on the last bytes only, so a
passage is cut alike wherever it stands, whatever was inserted before it.
Chunks are matched by a 128-bit digest.  A chunk is held by the first document that
has it; neighbouring chunks make a run while the same document holds them at the same
distance.  Runs are prolonged to both sides word by word until the words of the two
documents differ, and runs of ``MIN_WORDS`` words or more are reported, so that what is reported
stands in the named document as a whole; the first occurrence of a passage stays.
Words beyond chunks are compared by 16-bit marks: a run goes one word too far at an end in
one of 65536 cases.

Offsets count words (runs of characters other than space and U+0009 to U+000D).

Defined results: null and blank texts have no passage; texts of any length are
read whole; a repeated row is a repeat of the first row that holds its text; an
empty table gives an empty result; extra columns are ignored; rows with equal or
null keys are told apart.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.core.lineage import materialise
from vertexspark.core.skew import attach
from vertexspark.llm.common import annotate, fresh

MIN_WORDS = 50
MIN_BYTES, MAX_BYTES = 24, 512  # of a chunk
CUT_BITS = 2
WINDOW = 16  # bytes that the 16-bit gear hash depends on
CONTEXT, WIDER = 96, 8  # words by which runs may grow in a round, and how much further they may in the next one
SEED = 11

_WHITE = np.zeros(256, bool)
_WHITE[[9, 10, 11, 12, 13, 32]] = True
_GEAR = np.random.default_rng(SEED).integers(0, 1 << 16, 256, dtype=np.uint16)
_MARK = np.random.default_rng(SEED + 1).integers(0, 1 << 32, 256, dtype=np.uint32)


def gear(data: np.ndarray) -> np.ndarray:
    """Rolling hash of the last ``WINDOW`` bytes at every position."""
    h, step = _GEAR[data], 1
    while step < WINDOW:
        older = np.zeros_like(h)
        older[step:] = h[:-step]
        h = h + (older << np.uint16(step))
        step *= 2
    return h


def chunks(texts: list[str | None]) -> list[tuple[list[tuple[int, int, bytes]], bytes]]:
    """Per text its chunks (first word, words, digest) and 16-bit marks of its words, packed."""
    import xxhash

    gap = b"\n" * WINDOW
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    data = gap + gap.join(raw) + gap
    at = np.frombuffer(data, np.uint8)
    offset = np.cumsum([WINDOW, *[len(r) + WINDOW for r in raw]])
    white = _WHITE[at]
    edge = np.diff(white.astype(np.int8))
    starts, ends = np.flatnonzero(edge == -1) + 1, np.flatnonzero(edge == 1) + 1
    if not len(starts):
        return [([], b"") for _ in texts]
    may = (gear(at)[ends - 1] >> np.uint16(16 - CUT_BITS)) == 0
    within = np.arange(len(at), dtype=np.uint32)
    within -= np.repeat(within[starts], np.diff(np.append(starts, len(at)))) if starts[0] == 0 else np.concatenate([np.zeros(starts[0], np.uint32), np.repeat(within[starts], np.diff(np.append(starts, len(at))))])
    spelled = np.where(white, np.uint32(0), _MARK[at] * (2 * within + 1))
    marks = (np.add.reduceat(spelled, starts) >> np.uint32(16)).astype(np.uint16)
    first = np.searchsorted(starts, offset)
    starts_l, ends_l = starts.tolist(), ends.tolist()
    candidates = np.flatnonzero(may)
    bounds = np.searchsorted(candidates, first)
    candidates = candidates.tolist()
    digest = xxhash.xxh3_128_digest
    out = []
    for k in range(len(texts)):
        w0, w1 = int(first[k]), int(first[k + 1])
        found = []
        begin = w0
        if w1 > w0:
            for c in [*candidates[bounds[k] : bounds[k + 1]], w1 - 1]:
                if begin > c:
                    break
                while ends_l[c] - starts_l[begin] > MAX_BYTES and begin < c:  # no cut for long: cut by size
                    stop = begin + 1
                    while stop < c and ends_l[stop] - starts_l[begin] <= MAX_BYTES:
                        stop += 1
                    found.append((begin - w0, stop - begin, digest(data[starts_l[begin] : ends_l[stop - 1]])))
                    begin = stop
                if (ends_l[c] - starts_l[begin] >= MIN_BYTES or c == w1 - 1):
                    found.append((begin - w0, c + 1 - begin, digest(data[starts_l[begin] : ends_l[c]])))
                    begin = c + 1
        out.append((found, marks[w0:w1].tobytes()))
    return out


def chunk_rows(docs: DataFrame, key: str, text: str) -> DataFrame:
    """One row per chunk, and one per document with its packed word marks (seq -1)."""
    import pyarrow as pa

    rows = docs.select(F.col(key).alias("key"), F.monotonically_increasing_id().alias("rid"), F.col(text).alias("text"))
    schema = T.StructType([rows.schema["key"], T.StructField("rid", T.LongType()), T.StructField("seq", T.IntegerType()), T.StructField("word", T.IntegerType()), T.StructField("n", T.IntegerType()), T.StructField("digest", T.BinaryType()), T.StructField("marks", T.BinaryType())])

    def run(batches):
        for batch in batches:
            texts = batch.column(2).to_pylist()
            for i in range(0, len(texts), 200):
                at, seq, word, n, digests, marks = [], [], [], [], [], []
                for k, (found, packed) in enumerate(chunks(texts[i : i + 200])):
                    at += [i + k] * (len(found) + 1)
                    seq += range(-1, len(found))
                    word.append(0)
                    n.append(len(packed) // 2)
                    digests.append(None)
                    marks.append(packed)
                    for w, z, d in found:
                        word.append(w)
                        n.append(z)
                        digests.append(d)
                    marks += [None] * len(found)
                take = pa.array(at, pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), pa.array(seq, pa.int32()), pa.array(word, pa.int32()), pa.array(n, pa.int32()), pa.array(digests, pa.binary()), pa.array(marks, pa.binary())], names=schema.names)

    return rows.mapInArrow(run, schema)


def _common(a: bytes, b: bytes, from_end: bool) -> int:
    """Equal 16-bit marks at the facing ends of two contexts."""
    x, y = np.frombuffer(a, np.uint16), np.frombuffer(b, np.uint16)
    n = min(len(x), len(y))
    same = (x[::-1][:n] == y[::-1][:n]) if from_end else (x[:n] == y[:n])
    return n if same.all() else int(same.argmin())


def _grown(runs: DataFrame, marks: DataFrame, context: int) -> DataFrame:
    """``runs`` prolonged by up to ``context`` words a side; more tells that the words were equal that far."""
    ask = runs.select("run", F.explode(F.array(
        F.struct(F.lit(0).alias("what"), F.col("rid").alias("of"), F.col("start").alias("lo"), F.col("stop").alias("hi")),
        F.struct(F.lit(1).alias("what"), F.col("first").alias("of"), F.col("at").alias("lo"), (F.col("at") + F.col("stop") - F.col("start")).alias("hi")),
    )).alias("x")).select("run", "x.*")
    ask = materialise(ask, "ask")
    low = F.greatest(F.col("lo") - context, F.lit(0))
    left, right = F.substring("marks", 2 * low + 1, 2 * (F.col("lo") - low)), F.substring("marks", 2 * F.col("hi") + 1, F.lit(2 * context))
    # one document may hold passages of most others
    got = attach(ask, marks, "of", ask.groupBy("of").agg(F.count("*").alias("n")), ask.count(), F.col("run")).select("run", "what", left.alias("left"), right.alias("right"))
    pick = lambda what, col: F.max(F.when(F.col("what") == what, F.col(col)))
    met = got.groupBy("run").agg(pick(0, "left").alias("a"), pick(1, "left").alias("b"), pick(0, "right").alias("c"), pick(1, "right").alias("d")).join(runs, "run")
    out = T.StructType([*runs.schema.fields, T.StructField("more", T.BooleanType())])

    def grow(batches):
        import pyarrow as pa

        for batch in batches:
            c = {n: batch.column(n).to_pylist() for n in ("a", "b", "c", "d", "start", "stop", "at")}
            before = [_common(a or b"", b or b"", True) for a, b in zip(c["a"], c["b"], strict=True)]
            after = [_common(a or b"", b or b"", False) for a, b in zip(c["c"], c["d"], strict=True)]
            moved = {
                "start": pa.array([s - x for s, x in zip(c["start"], before, strict=True)], pa.int32()), "stop": pa.array([e + y for e, y in zip(c["stop"], after, strict=True)], pa.int32()),
                "at": pa.array([f - x for f, x in zip(c["at"], before, strict=True)], pa.int32()), "more": pa.array([x == context or y == context for x, y in zip(before, after, strict=True)]),
            }
            yield pa.RecordBatch.from_arrays([moved.get(f.name, batch.column(f.name) if f.name in batch.schema.names else None) for f in out], names=out.names)

    return met.mapInArrow(grow, out)


def repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """Passages that an earlier row holds too: ``key``, start_word, n_words, first_<key>, first_start_word."""
    table = materialise(chunk_rows(docs, key, text), "chunks")
    cut = table.where(F.col("seq") >= 0).select("rid", "seq", "word", "n", "digest")
    shared = cut.groupBy("digest").agg(F.min(F.struct("rid", "word")).alias("x"), F.max("rid").alias("last"), F.count("*").alias("n")).where(F.col("x.rid") < F.col("last"))
    shared = materialise(shared.select("digest", F.col("x.rid").alias("first"), F.col("x.word").alias("at"), F.col("n").alias("size")), "shared")
    again = attach(cut, shared.drop("size"), "digest", shared.select("digest", F.col("size").alias("n")), cut.count(), F.col("rid")).where("rid > first").select("rid", "seq", "word", "n", "first", "at")
    steps = Window.partitionBy("rid").orderBy("seq")
    last = lambda c: F.lag(c, 1).over(steps)
    goes_on = (F.col("seq") - last("seq") == 1) & (F.col("first") == last("first")) & (F.col("at") - F.col("word") == last("at") - last("word"))
    run = F.sum(F.when(goes_on, 0).otherwise(1)).over(steps)
    runs = again.withColumn("k", run).groupBy("rid", "k").agg(F.min("first").alias("first"), F.min("word").alias("start"), F.max(F.col("word") + F.col("n")).alias("stop"), F.min("at").alias("at"))
    runs = materialise(runs.select(F.monotonically_increasing_id().alias("run"), "rid", "first", "start", "stop", "at"), "runs")
    marks = table.where("seq = -1").select(F.col("rid").alias("of"), "marks")
    context, done = CONTEXT, None
    while True:  # until no run ends for want of context
        grown = materialise(_grown(runs, marks, context), "grown")
        some = grown.where("NOT more").drop("more")
        done = some if done is None else done.union(some)
        runs = grown.where("more").drop("more")
        if not runs.limit(1).count():
            break
        context *= WIDER
    # parts of one passage grow to the same whole
    whole = materialise(done.where(F.col("stop") - F.col("start") >= min_words).select("rid", "first", "start", "stop", "at").distinct(), "passages")
    named = table.where("seq = -1").select("rid", "key")
    own = whole.join(named, "rid")
    holders = named.select(F.col("rid").alias("first"), F.col("key").alias("first_key"))
    both = attach(own, holders, "first", whole.groupBy("first").agg(F.count("*").alias("n")), whole.count(), F.col("rid"))
    return both.select(F.col("key").alias(key), F.col("start").cast("long").alias("start_word"), (F.col("stop") - F.col("start")).cast("long").alias("n_words"), F.col("first_key").alias(f"first_{key}"), F.col("at").cast("long").alias("first_start_word"))


def without(docs: DataFrame, spans: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with the reported passages cut out of their texts; keys must be distinct."""
    k, held, pair = (fresh(docs, x) for x in ("k", "spans", "both"))
    per = spans.groupBy(F.col(key).alias(k)).agg(F.collect_list(F.struct("start_word", "n_words")).alias(held))
    both = docs.join(per, docs[key] == F.col(k), "left").drop(k)
    packed = both.withColumn(pair, F.struct(F.col(text).alias("t"), F.col(held).alias("s"))).drop(held)

    def start():
        import re

        word = re.compile(r"[^\x20\x09-\x0D]+")

        def cut(values: list) -> list:
            out = []
            for v in values:
                body, spans = v["t"], v["s"]
                if not spans or body is None:
                    out.append(body)
                    continue
                at = [m.span() for m in word.finditer(body)]
                kept, done = [], 0
                for s in sorted(spans, key=lambda s: s["start_word"]):
                    lo, hi = at[s["start_word"]][0], at[s["start_word"] + s["n_words"] - 1][1]
                    kept.append(body[done:lo])
                    done = max(done, hi)
                out.append("".join(kept) + body[done:])
            return [out]

        return cut

    return annotate(packed, pair, [T.StructField(text, T.StringType())], start).select(*docs.columns)


def op8(spark, sf_dir: str) -> DataFrame:
    return repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
