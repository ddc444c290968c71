import random
from collections import Counter, defaultdict

import numpy as np
import pytest

from vertexspark.llm import ngram_join as nj


def brute(rows, words, percent):
    """n-grams and smallest reachable id of every row, by comparing what shares an n-gram."""
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else ({tuple(w)} if w else set()))
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    index = defaultdict(list)
    for i, s in enumerate(sets):
        for g in s:
            index[g].append(i)
    for i, s in enumerate(sets):
        for j, n in Counter(j for g in s for j in index[g] if j > i).items():
            if 100 * n >= percent * (len(s) + len(sets[j]) - n):
                up[max(root(i), root(j))] = min(root(i), root(j))
    least = {}
    for i, (k, _) in enumerate(rows):
        if k is not None and sets[i]:
            least[root(i)] = min(least.get(root(i), k), k)
    return sorted((str(k), len(sets[i]), str(least.get(root(i), k) if sets[i] else k)) for i, (k, _) in enumerate(rows))


def cluster(r, size, edits, n=90):
    base = [f"w{r.randrange(10**6)}" for _ in range(n)]
    out = []
    for _ in range(size):
        w = list(base)
        for _ in range(r.randrange(edits + 1)):
            w[r.randrange(n)] = f"e{r.randrange(10**6)}"
        out.append(" ".join(w))
    return out


@pytest.mark.parametrize("words,percent", [(3, 90), (5, 80)])
def test_components_equal_brute_force(spark, words, percent, monkeypatch):
    monkeypatch.setattr(nj, "BLOCK", 8)  # so that groups take several blocks
    r = random.Random(words)
    texts = cluster(r, 60, 6) + cluster(r, 25, 3) + [" ".join(f"u{r.randrange(10**6)}" for _ in range(r.randrange(1, 60))) for _ in range(60)]
    line = " shared words of a licence line that very many texts hold at their end"
    texts = [t + line if k % 3 == 0 else t for k, t in enumerate(texts)]
    texts += ["", None, " \n", "one", "ONE", "one two", "one two", texts[0], texts[0].upper().lower()]
    r.shuffle(texts)
    rows = [(k * 7 % 1000, t) for k, t in enumerate(texts)] + [(None, texts[5]), (3, "same key other text here"), (3, "same key other text here")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumnRenamed("x", "x")
    got = nj.groups(docs.coalesce(1), words, percent).collect()
    assert sorted((str(x.doc_id), x.n_shingles, str(x.component_id)) for x in got) == brute(rows, words, percent)
    kept = [x for x in got if x.kept and x.n_shingles]
    assert len(kept) == len({x.component_id for x in got if x.n_shingles and x.component_id != 3}) + len([x for x in kept if x.component_id == 3])


def test_rows_keep_their_numbers_when_scans_are_split_anew(spark, monkeypatch, tmp_path):
    import corpus_pipeline
    from vertexspark.llm import mixing

    r = random.Random(11)
    texts = [t for _ in range(20) for t in cluster(r, 6, 2)]
    r.shuffle(texts)
    rows = [(k, t, "en", f"s{k % 3}", len(t)) for k, t in enumerate(texts)]
    path = str(tmp_path / "docs")
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars int").repartition(12).write.parquet(path)
    docs = spark.read.parquet(path)
    real, steps = nj.materialise, [0]

    def otherwise(df, tag, *rest):
        out = real(df, tag, *rest)
        steps[0] += 1
        spark.conf.set("spark.sql.files.maxPartitionBytes", ["2k", "64m", "9k"][steps[0] % 3])
        spark.conf.set("spark.sql.files.openCostInBytes", ["1", "4m", "100"][steps[0] % 3])
        return out

    for module in (nj, mixing):
        monkeypatch.setattr(module, "materialise", otherwise)
    try:
        want = brute([(k, t) for k, t, *_ in rows], 5, 80)
        got = nj.groups(docs).collect()
        assert sorted((str(x.doc_id), x.n_shingles, str(x.component_id)) for x in got) == want
        assert sorted(str(x.doc_id) for x in nj.one_of_each(docs).collect()) == sorted({c for _, _, c in want})
        mixed = Counter((x.doc_id, x.text) for x in corpus_pipeline.mixture(spark, docs, "").collect())
        plan = {x.doc_id: (x.taken, x["size"]) for x in mixing.mix(docs).collect()}
        assert all(sum(len(t.split()) * n for (d, t), n in mixed.items() if d == k) == taken for k, (taken, _) in plan.items())
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
        spark.conf.unset("spark.sql.files.openCostInBytes")


def test_overlaps_from_differences():
    r = random.Random(2)
    sets = [np.array(sorted(r.sample(range(60), r.randrange(5, 40)))) for _ in range(20)]
    got = nj.overlaps(sets)
    assert all(got[i, j] == len(set(sets[i]) & set(sets[j])) for i in range(20) for j in range(20))


def test_answers_derived_from_similar_sets_read_less():
    r = random.Random(4)
    base = [r.sample(range(10**6), 300) for _ in range(4)]
    sets = [np.array(sorted({*r.sample(b, 290), *r.sample(range(10**6), 5)})) for b in base for _ in range(30)]
    tally: list[int] = []
    got = nj.overlaps(sets, tally)
    assert all(got[i, j] == len(set(sets[i]) & set(sets[j])) for i in range(0, 120, 7) for j in range(120))
    assert 5 * tally[0] < tally[1]


def test_positions_leave_entries_out(spark):
    grams = list(range(100))
    sets = spark.createDataFrame([(1, 100, grams, [2] * 100), (2, 112, list(range(112)), [2] * 112)], "cid long, n long, grams array<long>, dfs array<long>")
    rows = nj._entries(sets, 90).where("cid = 1").collect()
    own, next_ = ({x.g for x in rows if x.b == b} for b in sorted({x.b for x in rows}))
    assert own == set(range(11)) and 0 in next_ and max(next_) < 10  # late positions admit no larger partner


def test_empty_table(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert nj.groups(docs).count() == 0 and nj.one_of_each(docs).count() == 0


def test_no_plan_grows_beyond_a_few_joins(spark, monkeypatch):
    """What the driver plans at once stays small: tables that several branches read are written."""
    real, joins = nj.materialise, {}

    def count(df):
        return df._jdf.queryExecution().executedPlan().toString().count("Join")

    def noted(df, tag, *rest):
        joins[tag] = count(df)
        return real(df, tag, *rest)

    monkeypatch.setattr(nj, "materialise", noted)
    texts = cluster(random.Random(6), 12, 4)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    joins["groups"] = count(nj.groups(docs))
    assert "links" in joins and max(joins.values()) <= 8, joins
