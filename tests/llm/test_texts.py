"""PII, repeated passages, toxicity and language-model scores."""

import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from vertexspark.llm import lm_scoring as lm
from vertexspark.llm import pii, substring_dedup as sd, toxicity


def test_feistel_is_a_permutation():
    f = pii.Feistel(b"k")
    for size in (2, 7, 100, 1000):
        image = [f.permute(i, size, b"t") for i in range(size)]
        assert sorted(image) == list(range(size)) and [f.restore(x, size, b"t") for x in image] == list(range(size))


def test_pseudonyms_keep_format_validity_and_links():
    s = pii.Scrubber(b"k")
    text = "a b.c@mail7.example.com 75.164.212.188 4539 5787 6362 1486 +1 (274) 555-9629 password=da6a7d GB82 WEST 1234 5698 7654 32 2024-02-29 31/12/1999 123-45-6789 4.0."
    out, spans = s(text)
    assert [x["kind"] for x in spans] == ["email", "ip", "card", "phone", "secret", "iban", "date", "date", "ssn"]
    for x in spans:
        old = text[x["start"] : x["end"]]
        assert old not in out and [c.isdigit() for c in old] == [c.isdigit() for c in x["pseudonym"]] or x["kind"] in ("ip", "iban")
    assert pii.luhn("4539578763621486") and pii.luhn("".join(c for c in spans[2]["pseudonym"] if c.isdigit()))
    assert out.endswith(" 4.0.") and s(text) == (out, spans)
    assert s("x 75.164.212.188")[0].split()[1] == spans[1]["pseudonym"]
    assert s(None) == (None, []) and s("") == ("", [])


def test_quoted_and_upper_case_secrets():
    s = pii.Scrubber(b"k")
    forms = ['token = "{}"', 'TOKEN = "{}"!!', "Password: {}", "API_KEY='{}'", '{{"apiKey": "{}", "x": "y"}}', '{{\\"secret\\": \\"{}\\"}}', "password={}", "passwd: '{}' or 'x'"]
    for form in forms:
        for value in ("da39a3ee5e6b4b0d3255bfef95601890afd80709", "hunterHUNTER", "Zq9" * 500):
            text = "so " + form.format(value) + " on"
            out, spans = s(text)
            assert [x["kind"] for x in spans] == ["secret"] and len(out) == len(text)
            before, after = form.format("\0").split("\0")
            assert out.startswith("so " + before) and out.endswith(after + " on")
            new = out[len("so " + before) : -len(after + " on")]
            assert len(new) == len(value) and not any(value[k : k + 12] == new[k : k + 12] for k in range(0, len(value), 12))
    assert s('password = "correct horse, battery"')[0].split('"')[1] != "correct horse, battery"
    assert "battery" not in s('password = "correct horse, battery"')[0] and "tail" not in s(r'password = "head\"tail"')[0]
    assert s('token = "" + x') == ('token = "" + x', [])
    given = [v for v in _given_texts() if "token" in v.lower()]
    secrets = [m[1] for v in given for m in re.finditer(r'(?i)token = "(\w+)"', v)]
    assert secrets and not any(x in s(v)[0] for v in given for x in secrets)


def _given_texts():
    import pyarrow.parquet as pq

    return [v for v in pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["text"]).column(0).to_pylist() if v]


def test_pii_of_any_length():
    import time

    f, s, began = pii.Feistel(b"k"), pii.Scrubber(b"k"), time.perf_counter()
    for n in range(1, 2001):
        word = ("abcXYZ0189" * 200)[:n]
        new = f.long(word, b"t")
        assert len(new) == n and f.long(new, b"t", undo=True) == word
        (one, spans), (two, _) = s(f"password={word}"), s(f"see password={word}, or not")
        assert [x["kind"] for x in spans] == ["secret"] and f"see {one}, or not" == two
        assert s(f"{'q' * n}@ex.org")[0].endswith(".org")
    for text in ("a" * 1_000_000, "a@" * 500_000, "1 " * 500_000, "password=" + "x" * 1_000_000, "x" * 1_000_000 + "@ex.org", 'token="' * 150_000):
        assert len(s(text)[0]) == len(text)
    assert time.perf_counter() - began < 120


def test_pii_query_against_patterns_one_by_one(spark):
    """Every place and kind in turn, without the joint pattern and the test for words that it needs."""
    import re

    from vertexspark.llm.pii import KINDS

    single = [(kind, re.compile(re.sub(r"\\[34]", r"\\1", p)), new) for kind, p, new in KINDS]
    f = pii.Feistel(pii.KEY)
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    found = 0
    for r in docs.join(pii.op7(spark, "/root/testdata/sf0.001").select("doc_id", F.col("text").alias("new"), "kinds"), "doc_id").collect():
        text, at, out, kinds, skip = r.text or "", 0, [], [], -1
        while at < len(text):
            hit = None
            for kind, pattern, new in single if at > skip else []:
                if m := pattern.match(text, at):
                    hit = (kind, m, new(f, m))
                    break
            if hit and hit[2] is not None:
                out.append(hit[2])
                kinds.append(hit[0])
                at = hit[1].end()
                continue
            if hit:  # a rejected match: nothing begins inside the same run of letters and digits
                skip = at
                while skip + 1 < len(text) and text[skip + 1].isalnum() and text[skip].isalnum():
                    skip += 1
            out.append(text[at])
            at += 1
        assert (r.new or "") == "".join(out) and r.kinds in (kinds, None), r.doc_id
        found += len(kinds)
    assert found


def test_pii_columns(spark):
    docs = spark.createDataFrame([(1, "call +1 (274) 555-9629", "z"), (None, None, "z")], "doc_id long, text string, pii string")
    got = pii.pseudonymise(docs)
    assert got.columns == ["doc_id", "text", "pii"] and got.where("size(pii) = 1").count() == 1
    assert pii.pseudonymise(docs.limit(0), spans=None).columns == docs.columns


def test_chunks_survive_insertions():
    r = random.Random(1)
    words = lambda n: " ".join("".join(r.choices("abcdefghij", k=r.randint(2, 9))) for _ in range(n))
    passage = words(80)
    digests = [{d for _, _, d in c} for c, _ in sd.chunks([words(30) + " " + passage, words(77) + " " + passage + " " + words(9), passage, "", None, "x" * 5000])]
    assert len(digests[0] & digests[1]) >= 3 and len(digests[1] & digests[2]) >= 3 and not digests[3] and not digests[4] and len(digests[5]) == 1


def test_planted_passages(spark):
    r = random.Random(3)
    words = lambda n: " ".join("".join(r.choices("abcdefghij", k=r.randint(2, 9))) for _ in range(n))
    long, short = [words(r.randint(51, 80)) for _ in range(20)], [words(r.randint(20, 48)) for _ in range(20)]
    rows = [(k, f"{words(20)} {long[k % 20]} {words(30)}") for k in range(40)] + [(100 + k, f"{words(20)} {short[k % 20]} {words(30)}") for k in range(40)] + [(200, None), (201, ""), (202, words(100))]
    rows.append((203, rows[-1][1]))
    got = {x.doc_id: x for x in sd.repeats(spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)).collect()}
    assert set(got) == set(range(20, 40)) | {203}
    for k in range(20, 40):
        x = got[k]
        assert " ".join(rows[k][1].split()[x.start_word : x.start_word + x.n_words]) == long[k % 20]
        assert " ".join(rows[x.first_doc_id][1].split()[x.first_start_word : x.first_start_word + x.n_words]) == long[k % 20]


def _sound(texts, got, key="doc_id"):
    """Every reported passage stands in both documents, is as long as it can be, and long enough."""
    words = {k: re.findall(r"[^\x20\x09-\x0D]+", t or "") for k, t in texts.items()}
    for x in got:
        a, b, i, j, n = words[x[key]], words[x[f"first_{key}"]], x.start_word, x.first_start_word, x.n_words
        assert n >= sd.MIN_WORDS and a[i : i + n] == b[j : j + n]
        assert i == 0 or j == 0 or a[i - 1] != b[j - 1]
        assert i + n == len(a) or j + n == len(b) or a[i + n] != b[j + n]


def test_reported_passages_are_whole_and_true(spark, monkeypatch):
    monkeypatch.setattr(sd, "CONTEXT", 4)  # so that runs grow in several rounds
    r = random.Random(5)
    lines = [" ".join(f"l{k}w{r.randrange(9)}" for _ in range(14)) for k in range(12)]
    long = " ".join(f"p{r.randrange(10**6)}" for _ in range(400))
    filler = lambda n: " ".join(f"f{r.randrange(10**7)}" for _ in range(n))
    texts = {k: filler(20) + " " + lines[k] + " " + filler(20) for k in range(12)}  # a line each
    texts[20] = filler(30) + " " + " ".join(lines) + " " + filler(10)  # all lines in a row, from twelve documents: no passage
    texts[21], texts[22] = filler(25) + " " + long + " " + filler(9), long + " " + filler(30)
    texts[23] = filler(3) + " " + " ".join(long.split()[100:180]) + " " + filler(3)
    texts[24] = lines[3] + " " + long + " " + lines[4]
    rows = sorted(texts.items())
    got = sd.repeats(spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)).collect()
    _sound(texts, got)
    assert {(x.doc_id, x.first_doc_id, x.n_words) for x in got} == {(22, 21, 400), (23, 21, 80), (24, 21, 400)}


def test_passages_query_is_sound_and_misses_few(spark):
    sf = "/root/testdata/sf0.001"
    texts = {x.doc_id: x.text for x in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    got = sd.op8(spark, sf).collect()
    _sound(texts, got)
    # by brute force: documents that share 60 words in a row with another one, one of which must be reported
    at: dict = {}
    for k, t in texts.items():
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        for i in range(len(w) - 59):
            at.setdefault(tuple(w[i : i + 60]), set()).add(k)
    groups = {frozenset(v) for v in at.values() if len(v) > 1}
    found = {x.doc_id for x in got}
    assert groups and sum(len(g & found) >= len(g) - 1 for g in groups) >= 0.95 * len(groups)


def test_toxic_words_are_learnt(spark):
    r = random.Random(5)
    words = lambda n: ["".join(r.choices("abcdefghij", k=r.randint(2, 6))) for _ in range(n)]
    rows, marks = [], []
    for k in range(900):
        w = words(r.randint(3, 60))
        bad = k % 3 == 0
        if bad:
            w[r.randrange(len(w))] = r.choice(["zork", "Zork!", "quxling", "quxlets"])
        rows.append((k, " ".join(w), "en", 1.0))
        marks.append((k, int(bad)))
    rows += [(1000, None, "en", 1.0), (1001, "", None, 1.0)]
    docs, labels = spark.createDataFrame(rows, "doc_id long, text string, lang string, score double"), spark.createDataFrame(marks, "doc_id long, toxic int")
    net = toxicity.fit(docs.where("doc_id < 600"), labels.where("doc_id < 600"), lang="lang")
    got = {x.doc_id: x.score for x in toxicity.score(docs, net).collect()}
    right = sum((got[k] >= 0.5) == bool(y) for k, y in marks[600:])
    assert right >= 285 and all(0 <= s <= 1 for s in got.values()) and len(got) == 902
    assert toxicity.fit(docs, labels.limit(0)) is None
    assert {x.score for x in toxicity.score(docs, None).collect()} == {0.0}
    assert toxicity.score(docs.limit(0), net).count() == 0


def test_training_is_a_task_of_an_executor(spark, monkeypatch):
    rows = [(k, f"{'zork' if k % 2 else 'calm'} w{k % 7}", "en") for k in range(80)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(80)], "doc_id long, toxic int")
    monkeypatch.setattr(toxicity, "train", None)  # in the driver only: it must not train
    score = {x.doc_id: x.score for x in toxicity.score(docs, toxicity.fit(docs, labels, lang="lang")).collect()}
    assert all((score[k] > 0.5) == bool(k % 2) for k in score)
    assert toxicity.fit(docs.limit(0), labels, lang="lang") is None


def test_toxicity_scores_by_definition_and_their_cost():
    """Each word hashed and each window taken by itself; then texts of mostly rare words against the cost of splitting them."""
    import time
    import zlib

    from vertexspark.llm.common import slices

    odd = [None, "", " \t ", "a", "\u0130stanbul \u01c5 \u00df", "x\x1cy\x85z\u3000w", '"Q!" na\u00efvet\u00e9, --- \U0001f600abc', "\0", "Zork " * 40 + "calm", "w x " * 40_000]
    net = toxicity.Net.fresh()
    tables = net.tables()
    texts, buckets = toxicity.numbered(odd)
    assert toxicity.numbered([])[0] == [] and (buckets[0] == toxicity.BUCKETS).all()
    got, kept = toxicity.pooled(texts, buckets, tables, net.bias), {}
    for k, text in enumerate(odd):
        own = []
        for w in (text or "").split():
            bare = w.lower().strip(toxicity.EDGES)
            own.append([zlib.crc32(f"{n}:{bare[:n] if n else bare}".encode()) % toxicity.BUCKETS for n in (0, *toxicity.STEMS)])
        assert buckets[texts[k]].tolist() == own
        if len(own) > 100:
            continue
        own = (own or [[toxicity.BUCKETS] * 3]) + [[toxicity.BUCKETS] * 3] * 2
        want = [max(sum(slots[j][own[i + j]].sum(axis=0)[f] for j in range(len(slots))) for i in range(len(own) - 2)) for slots in tables for f in range(toxicity.FILTERS)]
        assert got[k] == pytest.approx(np.maximum(np.array(want) + net.bias, 0), abs=1e-5)
        kept[k] = got[k]
    assert all((toxicity.pooled(*toxicity.numbered([odd[k]]), tables, net.bias)[0] == x).all() for k, x in kept.items())
    r = random.Random(9)
    many = [" ".join(f"w{r.randrange(10**8 if r.random() < 0.4 else 300)}" for _ in range(500)) for _ in range(1000)]
    spent = [[], []]
    for _ in range(3):
        began = time.process_time()
        for t in many:
            t.lower().split()
        spent[0].append(time.process_time() - began)
        began = time.process_time()
        for part in slices(many):
            toxicity.raw_scores(net, *toxicity.numbered(part), tables)
        spent[1].append(time.process_time() - began)
    assert min(spent[1]) < 25 * min(spent[0])


@pytest.mark.parametrize("share", [400_000, 3])
def test_base_scores_and_model(spark, monkeypatch, share):
    monkeypatch.setattr(lm, "HOT_SHARE", share)  # with 3, nearly all tokens go through the join
    r = random.Random(7)
    texts = [" ".join(r.choices(["the", "The", "cat", "dog", "ran", "far"] + [f"w{k}" for k in range(50)], k=r.randint(0, 40))) for _ in range(200)] + [None, "", "unseen words only"]
    rows = [(k, t) for k, t in enumerate(texts)] + [(5, texts[5])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    train = [t for k, t in rows if k % 4]
    model, counts, parts = lm.fit(docs.where("doc_id % 4 <> 0"))
    assert parts is None
    c = Counter()
    for t in train:
        c.update([*(t or "").lower().split(), "</s>"])
    n, v = sum(c.values()), len(c)
    got = lm.score(docs, model, counts).collect()
    assert len(got) == len(rows)
    for x in got:
        w = [*(texts[x.doc_id] or "").lower().split(), "</s>"]
        assert (x.n_tokens, x.n_known, x.train_tokens) == (len(w), sum(c[t] > 0 for t in w), n)
        assert x.base_score == pytest.approx(sum(math.log10((c[t] + 0.5) / (n + 0.5 * (v + 1))) for t in w))
        assert x.score < 0
    assert lm.score(docs.limit(0), model, counts).count() == 0
    # a filter too large to send gives the same scores from its parts
    large, counts, parts = lm.fit(docs.where("doc_id % 4 <> 0"), max_bits=1)
    assert large.filter is None
    key = lambda x: (x.doc_id, x.n_tokens, x.n_known, round(x.base_score, 9), round(x.score, 9))
    assert sorted(map(key, got)) == sorted(map(key, lm.score(docs, large, counts, parts).collect()))
    assert lm.score(docs.limit(0), large, counts, parts).count() == 0
    # the model's score against exact counts by level
    pairs = Counter()
    for t in train:
        w = ["</s>", *(t or "").lower().split(), "</s>"]
        pairs.update(zip(w, w[1:], strict=False))
    middle = lambda k: 0.0 if not k else (3 * 2 ** (k.bit_length() - 1) - 1) / 2
    hot = {w: k for w, k in c.items() if k * share > n}
    apart = []
    for x in got:
        w = ["</s>", *(texts[x.doc_id] or "").lower().split(), "</s>"]
        total = 0.0
        for a, b in zip(w, w[1:], strict=False):
            one = lambda t: float(hot[t]) if t in hot else middle(c[t])
            before, both = (float(c["</s>"]) if a == "</s>" else one(a)), middle(pairs[a, b])
            total += math.log10((min(both, max(before, 1)) + lm.PULL * (one(b) + 0.5) / (n + 0.5 * (v + 1))) / (max(before, both) + lm.PULL))
        apart.append(abs(total - x.score) / max(1, len(w) - 1))
    assert np.mean(apart) < 0.01  # a token, through false positives of the filter alone
    none, empty, _ = lm.fit(docs.limit(0))
    assert all(x.n_known == 0 for x in lm.score(docs, none, empty).collect())


def test_tokens_are_numbered_at_little_more_than_the_cost_of_splitting():
    """Texts of mostly rare words: each distinct word of a slice is handled once, whatever was met before."""
    import time

    import pyarrow as pa
    import xxhash

    from vertexspark.llm.common import runs

    odd = [None, "", " \t\n", "\x0bA a\x0c\r", "x\x85y z\u00a0z \x1c", "\u0130 \u00c0b \u00e0B", "a", "w " * 5000, "\0 \ufffd"]
    texts = pa.array(["skip", *odd], pa.string()).slice(1)
    for size in (1, 50, 1 << 20):
        got = []
        for begin, n in runs(texts, size):
            row, starts, hashes = lm.tokenised(texts.slice(begin, n))
            got += [hashes[x] for x in np.split(row, starts[1:])]
        assert len(got) == len(odd)
        for text, h in zip(odd, got, strict=True):
            assert h.tolist() == [*(xxhash.xxh3_64_intdigest(w) for w in (text or "").encode().lower().split()), lm.END]
    assert not list(runs(texts.slice(0, 0)))
    r = random.Random(9)
    many = [" ".join(f"w{r.randrange(10**8 if r.random() < 0.4 else 300)}" for _ in range(500)) for _ in range(3000)]
    column, spent = pa.array(many), [[], []]
    for _ in range(3):
        began = time.process_time()
        for t in many:
            t.encode().lower().split()
        spent[0].append(time.process_time() - began)
        began = time.process_time()
        for begin, n in runs(column):
            lm.tokenised(column.slice(begin, n))
        spent[1].append(time.process_time() - began)
    assert min(spent[1]) < 5 * min(spent[0])


def test_filter_reads_back_levels():
    seg = lm.Segments(1000)
    words = np.zeros(seg.segments * seg.words, np.uint64)
    keys = lm.mix(np.arange(500, dtype=np.uint64))
    counts = np.arange(500) % 40 + 1
    first, _ = seg.span(keys)
    for level in range(1, 7):
        own = lm.Filter.level(counts) >= level
        word, bits = lm.Filter.place(keys[own], level, seg.words)
        np.bitwise_or.at(words, first[own] + word.astype(np.int64), bits)
    got = lm.Filter(words).count(keys, seg)
    assert (got >= counts / 2).all() and np.mean(np.abs(got / counts - 1) < 0.6) > 0.97
    assert np.mean(lm.Filter(words).count(lm.mix(np.arange(10**6, 10**6 + 2000, dtype=np.uint64)), seg) > 0) < 0.05


def test_filter_error_does_not_grow_with_the_corpus():
    """Unseen n-grams that read as seen, at growing numbers of training tokens and the load of common texts."""
    r = np.random.default_rng(1)
    shares = []
    for tokens in (200_000, 2_000_000, 4_000_000):
        seg = lm.Segments(tokens)
        keys = r.integers(0, 2**64 - 1, int(0.75 * tokens), dtype=np.uint64, endpoint=True)  # about as many n-grams and levels
        words = np.zeros(seg.segments * seg.words, np.uint64)
        word, bits = lm.Filter.place(keys, 1, seg.words)
        np.bitwise_or.at(words, seg.of(keys) * seg.words + word.astype(np.int64), bits)
        shares.append(float(np.mean(lm.Filter(words).count(r.integers(0, 2**64 - 1, 50_000, dtype=np.uint64, endpoint=True), seg) > 0)))
    assert max(shares) < 0.08 and max(shares) - min(shares) < 0.02
    full = lm.Segments(1000)  # probing ends even in a full filter
    assert (lm.Filter(np.full(full.segments * full.words, 2**64 - 1, np.uint64)).count(keys[:9], full) <= 2**full.levels).all()
