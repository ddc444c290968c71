"""Language identification by segmentation-marginalised unigrams.

Every language has a probability for each piece of a fixed public vocabulary.
The probability of a word is the sum over all ways of cutting it into pieces,
which the forward algorithm gets in one pass; a text is the product over its
words.  The piece probabilities are fitted by expectation-maximisation on the
words of labelled texts.

Words are handled in groups of equal length, so that each step of the forward
recursion is one array operation over all of them and all languages.

Defined results: null texts and texts without a letter are ``und`` with score
0; without any labelled text every text is; texts of any length are read whole;
repeated rows are scored alike; an empty table gives an empty result; extra
columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterable, Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.core.lineage import materialise
from vertexspark.llm.common import annotate, bucket

MAX_DOCS_PER_LANG = 1500  # bound of the labelled sample that the pieces are fitted on
LANGUAGES = 256  # fitted and scored in one go; more are taken in several
ROUNDS = 3
TRAIN_WORD = 32  # longer words are counted in parts of so many characters
FLOOR = 1e-9  # probability of a character that no piece covers
SMOOTH = 0.05
CACHE_WORDS = 200_000
MARK = "▁"
_LETTER = re.compile(r"[^\W\d_]")


def vocabulary(path: str) -> list[str]:
    """Lower-case pieces of a sentencepiece model, without control and byte pieces."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    found = {sp.id_to_piece(k).lower() for k in range(sp.get_piece_size()) if not (sp.is_control(k) or sp.is_unknown(k) or sp.is_byte(k))}
    return sorted(found)


class Lattice:
    """Sums over the segmentations of words into pieces."""

    def __init__(self, pieces: Sequence[str]):
        self.none, self.floor = len(pieces), len(pieces) + 1
        self.longest = max(map(len, pieces), default=1)
        # a character's own piece, and its class among the characters of longer pieces
        self.single = np.full(0x110000, self.floor, np.int32)
        long = [(k, p) for k, p in enumerate(pieces) if len(p) > 1]
        for k, p in enumerate(pieces):
            if len(p) == 1:
                self.single[ord(p)] = k
        chars = sorted({c for _, p in long for c in p})
        self.kind = np.zeros(0x110000, np.int32)
        self.kind[[ord(c) for c in chars]] = np.arange(1, len(chars) + 1)
        # the longer pieces as a trie; inner nodes have a row of next nodes, others share row 0
        kind = {c: k for k, c in enumerate(chars, 1)}
        follow: list[dict[int, int]] = [{}, {}]
        piece = [self.none, self.none]
        for k, p in long:
            node = 1
            for c in p:
                node = follow[node].setdefault(kind[c], len(follow))
                if node == len(follow):
                    follow.append({})
                    piece.append(self.none)
            piece[node] = k
        self.piece = np.array(piece, np.int32)
        self.row = np.zeros(len(follow), np.int32)
        inner = [n for n, f in enumerate(follow) if f]
        self.row[inner] = np.arange(1, len(inner) + 1)
        self.next = np.zeros((len(inner) + 1, len(chars) + 1), np.int32)
        for r, n in enumerate(inner, 1):
            self.next[r, list(follow[n])] = list(follow[n].values())

    def padded(self, p: np.ndarray) -> np.ndarray:
        """Probabilities (pieces x languages) with the rows for no piece and for an unknown character."""
        return np.vstack([p, np.zeros((1, p.shape[1])), np.full((1, p.shape[1]), FLOOR)])

    def ids(self, words: Sequence[str], n: int) -> np.ndarray:
        """For words of n characters: the piece at [word, end - 1, length - 1]."""
        codes = np.array(words, dtype=f"<U{n}").view(np.uint32).reshape(len(words), n)
        kind = self.kind[codes]
        out = np.full((len(words), n, min(n, self.longest)), self.none, np.int32)
        out[:, :, 0] = self.single[codes]
        for begin in range(n):
            node = np.ones(len(words), np.int32)
            for k in range(1, min(n - begin, self.longest) + 1):
                node = self.next[self.row[node], kind[:, begin + k - 1]]
                if not node.any():
                    break
                if k > 1:
                    out[:, begin + k - 1, k - 1] = self.piece[node]
        return out

    @staticmethod
    def forward(ids: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """alpha [word, end, language] and the log scales taken out of the last column."""
        m, n, top = ids.shape
        alpha = np.zeros((n + 1, m, p.shape[1]))
        alpha[0] = 1
        logs = np.zeros((m, p.shape[1]))
        for end in range(1, n + 1):
            for k in range(1, min(end, top) + 1):
                alpha[end] += alpha[end - k] * p[ids[:, end - 1, k - 1]]
            if end % top == 0 and end < n:
                low = max(0, end - top + 1)
                s = alpha[low : end + 1].max(axis=0)
                alpha[low : end + 1] /= s
                logs += np.log(s)
        return alpha, logs

    @classmethod
    def of(cls, pieces: Sequence[str]) -> Lattice:
        """One lattice per process for a vocabulary."""
        name = hash(tuple(pieces))
        if name not in _lattices:
            _lattices[name] = cls(pieces)
        return _lattices[name]

    def log_probabilities(self, words: Iterable[str], p: np.ndarray) -> dict[str, np.ndarray]:
        """Natural log of each word's marginal probability in each language."""
        out: dict[str, np.ndarray] = {}
        by_length: dict[int, list[str]] = defaultdict(list)
        for w in words:
            by_length[len(w)].append(w)
        for n, group in by_length.items():
            step = max(1, 200_000 // (n * min(n, self.longest)))
            for i in range(0, len(group), step):
                part = group[i : i + step]
                alpha, logs = self.forward(self.ids(part, n), p)
                out.update(zip(part, np.log(alpha[n]) + logs, strict=True))
        return out

    def expected(self, counts: dict[str, np.ndarray], p: np.ndarray) -> np.ndarray:
        """Expected uses of each piece in each language, for words with counts by language."""
        got = np.zeros_like(p)
        by_length: dict[int, list[str]] = defaultdict(list)
        for w in counts:
            by_length[len(w)].append(w)
        for n, group in by_length.items():
            step = max(1, 200_000 // (n * min(n, self.longest)))
            for i in range(0, len(group), step):
                part = group[i : i + step]
                ids = self.ids(part, n)
                top = ids.shape[2]
                alpha = np.zeros((n + 1, len(part), p.shape[1]))
                beta = np.zeros_like(alpha)
                alpha[0] = beta[n] = 1
                for end in range(1, n + 1):
                    for k in range(1, min(end, top) + 1):
                        alpha[end] += alpha[end - k] * p[ids[:, end - 1, k - 1]]
                for end in range(n, 0, -1):
                    for k in range(1, min(end, top) + 1):
                        beta[end - k] += beta[end] * p[ids[:, end - 1, k - 1]]
                weight = np.array([counts[w] for w in part]) / np.maximum(alpha[n], 1e-300)
                for end in range(1, n + 1):
                    for k in range(1, min(end, top) + 1):
                        at = ids[:, end - 1, k - 1]
                        np.add.at(got, at, weight * alpha[end - k] * beta[end] * p[at])
        return got


_lattices: dict[int, Lattice] = {}


def marked(text: str) -> list[str]:
    return [MARK + w for w in text.lower().split()]


def train_words(text: str) -> list[str]:
    """The marked words, long ones in parts."""
    return [w[k : k + TRAIN_WORD] for w in marked(text) for k in range(0, len(w), TRAIN_WORD)]


def fit(docs: DataFrame, vocab: Sequence[str], lang: str = "lang", text: str = "text", key: str = "doc_id", per_lang: int = MAX_DOCS_PER_LANG, rounds: int = ROUNDS) -> tuple[list[str], np.ndarray]:
    """Languages and piece probabilities from labelled rows, at most about ``per_lang`` a language.

    Word counts stay distributed; the driver gets sums by piece and language only.  A language's
    probabilities depend on its own rows alone, so many languages are fitted some at a time.
    """
    docs = docs.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    sizes = {r[0]: r[1] for r in docs.groupBy(lang).count().toLocalIterator()}  # the languages of the model
    langs = sorted(sizes)
    if not langs:
        return [], np.zeros((len(vocab) + 2, 0))
    parts = []
    for i in range(0, len(langs), LANGUAGES):
        some = langs[i : i + LANGUAGES]
        own = docs if len(langs) <= LANGUAGES else docs.where(F.col(lang).isin(some))
        parts.append(_fitted(own, vocab, some, sizes, lang, text, key, per_lang, rounds))
    return langs, Lattice(vocab).padded(np.hstack(parts))


def _fitted(docs: DataFrame, vocab: Sequence[str], langs: list[str], sizes: dict[str, int], lang: str, text: str, key: str, per_lang: int, rounds: int) -> np.ndarray:
    spark = docs.sparkSession
    share = F.create_map(*[F.lit(x) for k in langs for x in (k, min(1_000_000, per_lang * 1_000_000 // sizes[k]))])
    sample = docs.where(F.pmod(F.xxhash64(F.col(key).cast("string"), F.lit("langs")), F.lit(1_000_000)) < share[F.col(lang)]).select(F.col(lang).alias("lang"), F.col(text).alias("text"))

    def count(frames):
        import pandas as pd

        for f in frames:
            seen = Counter()
            for one, body in zip(f["lang"], f["text"], strict=True):
                seen.update((one, w) for w in train_words(body))
            yield pd.DataFrame([(a, b, n) for (a, b), n in seen.items()], columns=["lang", "word", "n"])

    totals = sample.mapInPandas(count, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n")).repartition("word")
    totals = materialise(totals, "words")
    place = {k: i for i, k in enumerate(langs)}
    p = np.full((len(vocab), len(langs)), 1 / len(vocab))
    sent = spark.sparkContext.broadcast(list(vocab))  # the vocabulary is fixed
    for _ in range(rounds):
        now = spark.sparkContext.broadcast(p)

        def expect(frames, now=now):
            import pandas as pd

            grid = Lattice.of(sent.value)
            q = grid.padded(now.value)
            got = np.zeros_like(q)
            for f in frames:
                counts: dict[str, np.ndarray] = {}
                for one, w, n in zip(f["lang"], f["word"], f["n"], strict=True):
                    counts.setdefault(w, np.zeros(q.shape[1]))[place[one]] += n
                got += grid.expected(counts, q)
            at, to = np.nonzero(got[:-2] > 1e-9)
            yield pd.DataFrame({"piece": at, "lang": to, "n": got[at, to]})

        sums = totals.mapInPandas(expect, "piece long, lang long, n double").groupBy("piece", "lang").agg(F.sum("n")).collect()
        p = np.full((len(vocab), len(langs)), SMOOTH)
        for piece, one, n in sums:
            p[piece, one] += n
        p /= p.sum(axis=0)
    return p.astype(np.float64)


def identify(docs: DataFrame, vocab: Sequence[str], langs: list[str], p: np.ndarray, text: str = "text") -> DataFrame:
    """``docs`` with lang_pred and score, the posterior of that language under equal priors."""
    spark = docs.sparkSession
    cuts = [(langs[i : i + LANGUAGES], spark.sparkContext.broadcast(p[:, i : i + LANGUAGES])) for i in range(0, max(1, len(langs)), LANGUAGES)]  # vocabulary x languages
    words_sent = spark.sparkContext.broadcast(list(vocab))

    def start():
        grid = Lattice.of(words_sent.value)
        rows: dict[str, int] = {}
        table = np.zeros((0, sum(len(x) for x, _ in cuts)), np.float64)

        def tell(values: list) -> list:
            nonlocal table
            texts = [(x or "").lower() for x in values]
            parts = [x.split() for x in texts]
            if len(rows) > CACHE_WORDS:
                rows.clear()
                table = table[:0]
            new = list({w for part in parts for w in part if w not in rows}) if langs else []
            if new:
                found = []
                for _, q in cuts:
                    got = grid.log_probabilities([MARK + w for w in new], q.value)
                    found.append(np.array([got[MARK + w] for w in new]))
                base = len(rows)
                rows.update((w, base + k) for k, w in enumerate(new))
                table = np.vstack([table, np.hstack(found)])
            best, score = [], []
            for body, part in zip(texts, parts, strict=True):
                if not langs or not part or not _LETTER.search(body):
                    best.append("und")
                    score.append(0.0)
                    continue
                total = table[np.fromiter(map(rows.__getitem__, part), np.int64, len(part))].sum(axis=0)
                top = int(total.argmax())
                best.append(langs[top])
                score.append(float(1 / np.exp(total - total[top]).sum()))
            return [best, score]

        return tell

    return annotate(docs, text, [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())], start)


def held_out(key: Column) -> Column:
    return bucket(key, 4) == 2


def op2(spark, sf_dir: str) -> DataFrame:
    from vertexspark import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    vocab = vocabulary(_tokenizer_assets.path("piece_bpe_32k.model"))
    langs, p = fit(docs.where(~held_out(F.col("doc_id"))).select("doc_id", "lang", "text"), vocab)
    rows = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    return identify(rows, vocab, langs, p).drop("text")
