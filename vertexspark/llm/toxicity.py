"""Toxicity scores from a convolutional text classifier trained in numpy.

A word and its first letters are hashed, and their embeddings added, so that
forms of one stem are near each other; filters of several widths slide over the
words and each keeps its largest response in the text (max pooling), from which
a logistic layer makes the score.  As an embedding meets a filter only through
their product, the products of all buckets with all filter slots are tabled
once, and scoring a text is a few look-ups and additions a word.

The classifier is fitted on a bounded sample of labelled rows (scores are of whole
texts of any length), its score is calibrated on rows set aside from that sample,
and each language gets the threshold at which its set-aside rows reach the wanted
precision.  The language chooses a threshold only; it is never an input of the score.

Defined results: null and empty texts are scored as a text without words; texts
of any length are read whole; repeated rows get equal scores; without labelled
rows of both kinds every score is 0; an empty table gives an empty result; extra
columns are kept by :func:`score`.
"""

from __future__ import annotations

import pickle
import zlib
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.llm.common import annotate, bucket, numbered_words

MAX_DOCS_PER_CLASS = 2500  # bound of the labelled sample, in rows of each label
MAX_CHARS = 20_000  # and of its texts: longer ones are not drawn, so that 100 million characters at most reach the training task
BUCKETS, DIMS, WIDTHS, FILTERS = 1 << 16, 16, (1, 2, 3), 12
STEMS = (4, 5)  # letters of the beginnings that are hashed beside the word
EPOCHS, BATCH, RATE, SEED = 12, 16, 0.01, 5
STRIDE = 1 << 15  # window positions of which responses are held at once
THRESHOLD = 0.7
PRECISION = 0.9  # wanted of each language's threshold
PAD = 0  # number of the empty slots around a text; their bucket is BUCKETS
EDGES = ".,;:!?\"'()[]{}*#$%&|<>-_~`…«»¿¡"


def hashed(words: Iterable[str]) -> np.ndarray:
    """Buckets of words and of their beginnings, a row for each word."""
    crc32, (whole, *seeds) = zlib.crc32, [zlib.crc32(b"%d:" % n) for n in (0, *STEMS)]
    stems, out = list(zip(STEMS, seeds, strict=True)), []
    put = out.append
    for word in words:
        bare = word.lower().strip(EDGES)
        coded = bare.encode("utf-8", "surrogatepass")
        put(crc32(coded, whole))
        plain = len(coded) == len(bare)  # a letter is a byte
        for n, seed in stems:
            put(crc32(coded[:n] if plain else bare[:n].encode("utf-8", "surrogatepass"), seed))
    return (np.array(out, np.uint32) % np.uint32(BUCKETS)).astype(np.int32).reshape(-1, 1 + len(STEMS))


def numbered(texts: Sequence[str | None]) -> tuple[list[np.ndarray], np.ndarray]:
    """Numbers of the words of some texts, and the buckets of each number; each distinct word is hashed once."""
    import pyarrow as pa

    numbers, sizes, distinct = numbered_words(pa.array(texts, pa.string()), "utf8_split_whitespace")
    pad = np.full((1, 1 + len(STEMS)), BUCKETS, np.int32)
    return np.split(numbers + 1, np.cumsum(sizes)[:-1])[: len(texts)], np.vstack([pad, hashed(distinct.to_numpy(zero_copy_only=False))])


@dataclass
class Net:
    """Weights; ``tables`` holds bucket x filter products for each width and slot."""

    embed: np.ndarray
    conv: list[np.ndarray]
    bias: np.ndarray
    out: np.ndarray
    out_bias: float = 0.0
    slope: float = 1.0
    shift: float = 0.0
    thresholds: dict[str, float] = field(default_factory=dict)

    @classmethod
    def fresh(cls, seed: int = SEED) -> Net:
        r = np.random.default_rng(seed)
        embed = r.normal(0, 0.1, (BUCKETS + 1, DIMS)).astype(np.float32)
        embed[BUCKETS] = 0
        conv = [r.normal(0, 1 / np.sqrt(w * DIMS), (w, DIMS, FILTERS)).astype(np.float32) for w in WIDTHS]
        n = FILTERS * len(WIDTHS)
        return cls(embed, conv, np.zeros(n, np.float32), r.normal(0, 0.3, n).astype(np.float32))

    def tables(self) -> list[list[np.ndarray]]:
        return [[self.embed @ slot for slot in filters] for filters in self.conv]


def _strip(texts: Sequence[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All texts in one row with pads between them; where each starts and its positions' owner bounds."""
    gap = np.full(max(WIDTHS) - 1, PAD, np.int32)
    parts, starts, at = [gap], [], len(gap)
    for t in texts:
        body = t if len(t) else gap[:1]
        starts.append(at)
        parts += [body, gap]
        at += len(body) + len(gap)
    return np.concatenate(parts), np.array(starts, np.int64), np.array([max(1, len(t)) for t in texts], np.int64)


def _distinct(row: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The numbers below n that occur, and the place of each entry among them."""
    place = np.zeros(n, np.int32)
    place[row] = 1
    seen = np.flatnonzero(place)
    place[seen] = np.arange(len(seen), dtype=np.int32)
    return seen, place[row]


def pooled(texts: Sequence[np.ndarray], buckets: np.ndarray, tables: list[list[np.ndarray]], bias: np.ndarray) -> np.ndarray:
    """Largest response of every filter in every text.

    A window belongs to the text in which it starts; windows past the last word
    see pads.
    """
    row, starts, sizes = _strip(texts)
    seen, row = _distinct(row, len(buckets))
    own = buckets[seen].T
    ends = starts + sizes
    out = []
    for width, slots in zip(WIDTHS, tables, strict=True):
        n = len(row) - width + 1
        parts = [slot.take(own[0], axis=0) for slot in slots]
        for part, slot in zip(parts, slots, strict=True):
            for more in own[1:]:
                part += slot.take(more, axis=0)
        best = np.full((len(starts), FILTERS), -np.inf, np.float32)
        for lo in range(0, n, STRIDE):
            hi = min(n, lo + STRIDE)
            i, j = int(np.searchsorted(ends, lo, "right")), int(np.searchsorted(starts, hi))
            if i >= j:
                continue
            response = parts[0].take(row[lo:hi], axis=0)
            for k in range(1, width):
                response += parts[k].take(row[lo + k : hi + k], axis=0)
            bounds = np.empty(2 * (j - i), np.int64)
            bounds[0::2], bounds[1::2] = np.maximum(starts[i:j], lo) - lo, np.minimum(ends[i:j], hi) - lo
            peak = np.maximum.reduceat(response, bounds[:-1] if bounds[-1] == hi - lo else bounds, axis=0)[0::2]
            np.maximum(best[i:j], peak, out=best[i:j])
        out.append(best)
    return np.maximum(np.concatenate(out, axis=1) + bias, 0)


def train(texts: Sequence[np.ndarray], buckets: np.ndarray, labels: np.ndarray, epochs: int = EPOCHS, seed: int = SEED) -> Net:
    """Adam on the logistic loss, both classes weighing the same; gradients flow through the winning windows."""
    net, r = Net.fresh(seed), np.random.default_rng(seed + 1)
    state = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in {"embed": net.embed, "bias": net.bias, "out": net.out, "ob": np.zeros(1, np.float32)}.items()}
    state |= {f"c{w}": [np.zeros_like(c), np.zeros_like(c)] for w, c in zip(WIDTHS, net.conv, strict=True)}
    share = labels.mean()
    weight = np.where(labels == 1, 0.5 / share, 0.5 / (1 - share))
    step = 0

    def adam(name: str, value: np.ndarray, grad: np.ndarray, rows=slice(None)) -> None:
        m, v = state[name]
        m[rows] = 0.9 * m[rows] + 0.1 * grad
        v[rows] = 0.99 * v[rows] + 0.01 * grad * grad
        value[rows] -= RATE * (m[rows] / (1 - 0.9**step)) / (np.sqrt(v[rows] / (1 - 0.99**step)) + 1e-6)

    out_bias = np.zeros(1, np.float32)
    for _ in range(epochs):
        order = r.permutation(len(texts))
        for i in range(0, len(order), BATCH):
            step += 1
            batch = order[i : i + BATCH]
            row, starts, sizes = _strip([texts[k] for k in batch])
            seen, back = _distinct(row, len(buckets))
            own = buckets[seen]
            part = net.embed[own].sum(axis=1)
            peaks, places = [], []
            for width, filters in zip(WIDTHS, net.conv, strict=True):
                n = len(row) - width + 1
                response = (part @ filters[0])[back[:n]]
                for k in range(1, width):
                    response = response + (part @ filters[k])[back[k : n + k]]
                at = np.stack([s + response[s : min(s + z, n)].argmax(axis=0) for s, z in zip(starts, sizes, strict=True)])
                places.append(at)
                peaks.append(np.take_along_axis(response, at, 0))
            raw = np.concatenate(peaks, axis=1) + net.bias
            hidden = np.maximum(raw, 0)
            keep = (r.random(hidden.shape) > 0.3) / 0.7
            logit = (hidden * keep) @ net.out + out_bias[0]
            slip = ((1 / (1 + np.exp(-np.clip(logit, -30, 30))) - labels[batch]) * weight[batch] / len(batch)).astype(np.float32)
            d_raw = (slip[:, None] * net.out * keep * (raw > 0)).astype(np.float32)
            d_embed = np.zeros_like(part)
            for j, (width, filters, at) in enumerate(zip(WIDTHS, net.conv, places, strict=True)):
                d = d_raw[:, j * FILTERS : (j + 1) * FILTERS]
                grad = np.zeros_like(filters)
                for k in range(width):
                    where = back[at + k]  # text x filter
                    grad[k] = np.einsum("tfd,tf->df", part[where], d)
                    np.add.at(d_embed, where, d[..., None] * filters[k].T[None])
                adam(f"c{width}", filters, grad + 1e-5 * filters)
            moved, slot = np.unique(own, return_inverse=True)
            d_bucket = np.zeros((len(moved), DIMS), np.float32)
            hit = np.flatnonzero(d_embed.any(axis=1))
            slot = slot.reshape(own.shape)
            for c in range(own.shape[1]):
                np.add.at(d_bucket, slot[hit, c], d_embed[hit])
            live = moved != BUCKETS
            adam("embed", net.embed, d_bucket[live] + 1e-6 * net.embed[moved[live]], moved[live])
            adam("bias", net.bias, d_raw.sum(axis=0))
            adam("ob", out_bias, slip.sum(keepdims=True))
            adam("out", net.out, ((hidden * keep) * slip[:, None]).sum(axis=0) + 1e-4 * net.out)
    net.out_bias = float(out_bias[0])
    return net


def raw_scores(net: Net, texts: Sequence[np.ndarray], buckets: np.ndarray, tables: list[list[np.ndarray]] | None = None) -> np.ndarray:
    tables = tables or net.tables()
    return np.concatenate([pooled(texts[i : i + 256], buckets, tables, net.bias) @ net.out + net.out_bias for i in range(0, len(texts), 256)] or [np.zeros(0)])


def calibrate(net: Net, raw: np.ndarray, labels: np.ndarray, prior: float, langs: Sequence[str | None]) -> None:
    """Logistic scale for the real share of the classes, then a threshold for each language."""
    share = labels.mean()
    weight = np.where(labels == 1, prior / share, (1 - prior) / (1 - share))
    a, b = 1.0, 0.0
    for _ in range(50):  # Newton steps on two parameters, lightly pulled to a = 1
        p = 1 / (1 + np.exp(-np.clip(a * raw + b, -30, 30)))
        g = np.array([(weight * (p - labels) * raw).sum() + 0.1 * (a - 1), (weight * (p - labels)).sum()])
        h = weight * p * (1 - p)
        hess = np.array([[(h * raw * raw).sum() + 0.1, (h * raw).sum()], [(h * raw).sum(), h.sum() + 1e-6]])
        move = np.linalg.solve(hess, g)
        a, b = a - np.clip(move[0], -1, 1), b - np.clip(move[1], -1, 1)
    net.slope, net.shift = float(max(a, 1e-3)), float(b)
    p = 1 / (1 + np.exp(-np.clip(net.slope * raw + net.shift, -30, 30)))
    for lang in {x for x in langs if x is not None}:
        own = np.array([x == lang for x in langs])
        order = np.argsort(-p[own], kind="stable")
        if labels[own].sum() < 10:
            continue
        hits = (labels * weight)[own][order].cumsum()
        precision = hits / weight[own][order].cumsum()
        good = np.flatnonzero(precision >= PRECISION)
        if good.size:
            net.thresholds[lang] = float(np.clip(p[own][order][good[-1]], 0.3, 0.9))


def fit(docs: DataFrame, labels: DataFrame, text: str = "text", label: str = "toxic", lang: str | None = None, key: str = "doc_id", per_class: int = MAX_DOCS_PER_CLASS) -> Net | None:
    """A net from at most about ``per_class`` rows of each label; None without both labels.

    The labels are sampled before they meet the texts, so that only the sample
    travels.  Training is one task's work: texts and training state never reach the driver.
    """
    marks = labels.where(F.col(label).isin(0, 1)).groupBy(F.col(key).alias("_id")).agg(F.max(label).alias("_y"))
    sizes = {int(r[0]): r[1] for r in marks.groupBy("_y").count().collect()}
    if len(sizes) < 2:
        return None
    share = F.when(F.col("_y") == 1, min(1.0, per_class / sizes[1])).otherwise(min(1.0, per_class / sizes[0]))
    draw = F.pmod(F.xxhash64(F.col("_id").cast("string"), F.lit("toxic")), F.lit(1_000_000))
    few = marks.withColumn("_d", draw).where(F.col("_d") < share * 1_000_000)  # about 2 * per_class rows
    short = docs.where(F.length(F.coalesce(F.col(text), F.lit(""))) <= MAX_CHARS)
    kept = short.join(F.broadcast(few), F.col(key) == F.col("_id")).select(F.col("_d").alias("d"), F.col(text).alias("t"), F.col("_y").cast("int").alias("y"), (F.col(lang) if lang else F.lit(None).cast("string")).alias("l"))
    prior = sizes[1] / sum(sizes.values())

    def run(batches):
        import pyarrow as pa

        rows = [row for batch in batches for row in zip(*(c.to_pylist() for c in batch.columns), strict=True)]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(learnt(rows, prior))], pa.binary())], names=["net"])

    # one task gets the sample, which is bounded; the driver gets the net alone
    found = kept.repartition(1).mapInArrow(run, "net binary").first()
    return pickle.loads(found["net"]) if found else None


def learnt(kept: list[tuple[int, str | None, int, str | None]], prior: float) -> Net:
    """A net from rows of draw, text, label and language, in any order."""
    kept = sorted(kept, key=lambda r: (r[0], r[2], r[1] or ""))
    (texts, buckets), y = numbered([t for _, t, _, _ in kept]), np.array([mark for _, _, mark, _ in kept])
    aside = np.arange(len(kept)) % 5 == 0
    if min(y[~aside].sum(), (1 - y[~aside]).sum(), y[aside].sum(), (1 - y[aside]).sum()) == 0:
        aside[:] = False
    net = train([t for t, a in zip(texts, aside, strict=True) if not a], buckets, y[~aside])
    use = aside if aside.any() else ~aside
    raw = raw_scores(net, [t for t, u in zip(texts, use, strict=True) if u], buckets)
    calibrate(net, raw, y[use], prior, [r[3] for r, u in zip(kept, use, strict=True) if u])
    return net


def score(docs: DataFrame, net: Net | None, text: str = "text", name: str = "score") -> DataFrame:
    """``docs`` with a score between 0 and 1 in column ``name``."""
    sent = docs.sparkSession.sparkContext.broadcast(net)  # of fixed size

    def start():
        model = sent.value
        tables = model.tables() if model else None

        def work(values: list) -> list:
            if model is None:
                return [[0.0] * len(values)]
            raw = raw_scores(model, *numbered(values), tables)
            return [(1 / (1 + np.exp(-np.clip(model.slope * raw + model.shift, -30, 30)))).astype(float)]

        return work

    return annotate(docs, text, [T.StructField(name, T.DoubleType())], start)


def flagged(net: Net | None, lang: Column, name: str = "score") -> Column:
    """Whether the score reaches the threshold of the row's language (the common one for others)."""
    if net is None or not net.thresholds:
        return F.col(name) >= THRESHOLD
    table = F.create_map(*[F.lit(x) for item in sorted(net.thresholds.items()) for x in item])
    return F.col(name) >= F.coalesce(table[F.coalesce(lang, F.lit(""))], F.lit(THRESHOLD))


def held_out(key: Column) -> Column:
    return bucket(key, 3) == 1


def train_net(docs: DataFrame, labels: DataFrame) -> Net | None:
    """The net of the contract: fitted on documents outside the held-out third."""
    return fit(docs.where(~held_out(F.col("doc_id"))), labels.where(~held_out(F.col("doc_id"))), lang="lang")


def op9(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    net = train_net(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    rows = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    return score(rows, net).drop("text").withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))
