"""Exact Jaccard join of n-gram sets, and the groups that its links make.

Sets of equal content are one class.  Of the classes, most cannot link at all:
a set needs as large a share of its n-grams in common with one other set as the
threshold asks, so a set of whose n-grams too few occur in any other set is out.
That test runs on packed arrays of hashes, dealt by hash; it is repeated on what
is left.

Set relations save the rest of the work twice.  In the index, an entry knows the
position of its n-gram in the set's order, rarest first, and with it how large a
partner may be that shares nothing before that position.  Lists are cut into blocks by
size; an entry is left out of the block of larger sets, and of a list, where its
position admits no partner of the sizes there.  Sets that meet in no block never
meet again.

In the comparison, a set's answers are derived from those of a highly similar set
that has been answered: overlaps with all others are taken over and corrected by
the few n-grams in which the two sets differ.  Sets that link with the most central set of
their candidate group are joined through it; they are compared with the others only
where their own n-grams beyond the centre's could make up for what the others lack.

Defined results: null and blank texts have an empty set and link with nothing;
a text of fewer words than an n-gram is one n-gram; texts of any length are read
whole; rows of equal content link; rows with null keys take part, and a group's
name is its smallest non-null key; an empty table gives an empty result; extra
columns are ignored.  Rows are numbered once and written with their numbers;
every later step reads that table, so a number names one row however scans are
split.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.algo.star_components import SERIAL_EDGES, star_components
from vertexspark.core.lineage import materialise, release
from vertexspark.core.skew import attach
from vertexspark.llm.common import fresh
from vertexspark.llm.lm_scoring import mix

WORDS, PERCENT = 5, 80  # defaults of near-duplicate stages
BLOCK = 128  # sets compared in one go
DOCS_PER_SEGMENT, MAX_SEGMENTS = 1000, 1 << 17
DEAL_GRAMS = 1_000_000  # n-grams of rows that a task deals in one go, beyond one text
NOBODY = 0xFFFF  # owner of an n-gram that its task has counted already
CACHE_WORDS = 100_000
MARK_BITS, MAX_MARKS = 16, 1 << 30  # bits per wanted key, and in all (128 MB): what is sent to all workers
_STEP = np.uint64(0x9E3779B97F4A7C15)


class Shingler:
    """Sorted distinct 64-bit hashes of the n-grams of a text."""

    def __init__(self, words: int):
        self.n, self.known = words, {}

    def __call__(self, text: str | None) -> np.ndarray:
        import xxhash

        parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
        if not parts:
            return np.zeros(0, np.uint64)
        known = self.known
        try:
            own = [known[w] for w in parts]
        except KeyError:
            if len(known) > CACHE_WORDS:
                known.clear()
            for w in parts:
                if w not in known:
                    known[w] = xxhash.xxh3_64_intdigest(w)
            own = [known[w] for w in parts]
        h = np.array(own, np.uint64)
        width = min(self.n, len(h))
        acc = np.full(len(h) - width + 1, width, np.uint64)
        for k in range(width):
            acc = mix(acc * _STEP + h[k : len(h) - width + 1 + k])
        return np.unique(acc)


def _digest(grams: np.ndarray) -> int:
    import xxhash

    return xxhash.xxh3_64_intdigest(grams.tobytes()) - (1 << 63) if len(grams) else 0


def least_shared(n: int, percent: int) -> int:
    """N-grams that a set of n must share with a partner."""
    return -(-percent * n // 100)


def marks(keys: DataFrame, column: str) -> tuple[np.ndarray, int]:
    """A bitmap of hashed keys of bounded size; other keys may pass it, the given ones always do."""
    import pyarrow as pa

    n = keys.count()
    bits = int(min(max(1 << 16, 1 << (MARK_BITS * n).bit_length()), MAX_MARKS))
    page = min(bits, 1 << 19)
    at = keys.select(_slot_of(F.col(column), bits).alias("p")).select(F.floor(F.col("p") / page).alias("page"), F.pmod("p", F.lit(page)).alias("p"))

    def draw(key, table):
        own = np.zeros(page, bool)
        own[table.column("p").to_numpy()] = True
        return pa.table({"page": pa.array([key[0].as_py()], pa.int64()), "bits": pa.array([np.packbits(own).tobytes()], pa.binary())})

    out = np.zeros(bits // 8, np.uint8)
    for k, raw in at.distinct().groupBy("page").applyInArrow(draw, "page long, bits binary").toLocalIterator():
        out[k * page // 8 : (k + 1) * page // 8] = np.frombuffer(raw, np.uint8)
    return out, bits


def _slot_of(key: Column, bits: int) -> Column:
    return F.pmod(F.xxhash64(F.coalesce(key.cast("string"), F.lit(""))), F.lit(bits).cast("long"))


def numbered(docs: DataFrame, rid: str) -> DataFrame:
    """``docs`` written with a number for every row."""
    return materialise(docs.withColumn(rid, F.monotonically_increasing_id()), "numbered")


def described(docs: DataFrame, words: int, key: str, text: str, with_sets: bool, wanted: tuple[np.ndarray, int] | None = None, rid: str = "rid") -> DataFrame:
    """rid, key, n, class id (0 for empty sets) and, if asked for, the n-grams; ``docs`` are numbered.

    With ``wanted``, rows whose key it does not mark are passed over.
    """
    import pyarrow as pa

    slot = _slot_of(F.col(key), wanted[1]) if wanted else F.lit(0).cast("long")
    rows = docs.select(F.col(rid).alias("rid"), F.col(key).alias("key"), F.col(text).alias("text"), slot.alias("slot"))
    sent = docs.sparkSession.sparkContext.broadcast(wanted[0]) if wanted else None
    fields = [rows.schema["rid"], rows.schema["key"], T.StructField("n", T.LongType()), T.StructField("cid", T.LongType())]
    if with_sets:
        fields.append(T.StructField("grams", T.ArrayType(T.LongType())))

    def run(batches):
        shingles = Shingler(words)
        for batch in batches:
            if sent is not None:
                p = batch.column(3).to_numpy()
                batch = batch.filter(pa.array((sent.value[p >> 3] >> (7 - (p & 7)).astype(np.uint8)) & 1 == 1))
            texts = batch.column(2).to_pylist()
            for i in range(0, max(1, len(texts)), 1000):
                sets = [shingles(t) for t in texts[i : i + 1000]]
                arrays = [batch.column(0).slice(i, len(sets)), batch.column(1).slice(i, len(sets)), pa.array([len(s) for s in sets], pa.int64()), pa.array([_digest(s) for s in sets], pa.int64())]
                if with_sets:
                    offsets = pa.array(np.cumsum([0, *map(len, sets)]), pa.int32())
                    flat = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
                    arrays.append(pa.ListArray.from_arrays(offsets, pa.array(flat.view(np.int64))))
                yield pa.RecordBatch.from_arrays(arrays, names=[f.name for f in fields])

    return rows.mapInArrow(run, T.StructType(fields))


def classes(docs: DataFrame, words: int, key: str, text: str, n_docs: int, rid: str = "rid") -> DataFrame:
    """rid, key, n, cid (class, 0 for empty sets) and shared of every row; ``docs`` are numbered.

    shared: how many of the row's n-grams occur in another set too, never too few; 0 for rows
    whose set another row of their task has.  An n-gram that several sets of one batch hold is
    counted there and sent on once, so what a common n-gram costs grows with batches, not
    with rows.  Others travel packed: a segment of hashes and 32 bits within it.
    """
    import pyarrow as pa

    segments = int(min(max(128, n_docs // DOCS_PER_SEGMENT), MAX_SEGMENTS))
    rows = docs.select(F.col(rid).alias("rid"), F.col(key).alias("key"), F.col(text).alias("text"))
    facts = pa.schema([("at", pa.int64()), ("n", pa.int64()), ("cid", pa.int64()), ("shared", pa.int64())])
    names = ["segment", "base", "grams", "owners", "facts"]

    def parcel(ids: list, keys, sets: list, digests: list, fresh_: list):
        """One batch as packed rows: its facts, and its n-grams by segment."""
        shared = np.zeros(len(ids), np.int64)
        segs, packed, owners = [], [], []
        if any(fresh_):
            use = [k for k, f in enumerate(fresh_) if f]
            grams = np.concatenate([sets[k] for k in use])
            owner = np.repeat(np.array(use, np.uint16), [len(sets[k]) for k in use])
            by = np.argsort(grams, kind="stable")
            grams, owner = grams[by], owner[by]
            new = np.concatenate([[True], grams[1:] != grams[:-1]])
            twice = ~new
            twice[:-1] |= ~new[1:]
            shared += np.bincount(owner[twice], minlength=len(ids))
            owner[twice] = NOBODY
            grams, owner = grams[new], owner[new]
            where = ((grams >> np.uint64(32)) % np.uint64(segments)).astype(np.int64)
            by = np.argsort(where, kind="stable")
            low, owner, where = grams[by].astype(np.uint32), owner[by], where[by]
            cuts = np.flatnonzero(np.diff(where, prepend=-1))
            ends = np.append(cuts[1:], len(where))
            segs = where[cuts].tolist()
            packed = [low[a:b].tobytes() for a, b in zip(cuts, ends, strict=True)]
            owners = [owner[a:b].tobytes() for a, b in zip(cuts, ends, strict=True)]
        table = pa.table([pa.array(ids, pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests, pa.int64()), pa.array(shared)], schema=facts).append_column("key", keys)
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, table.schema) as w:
            w.write_table(table)
        segs.append(int(mix(np.array([ids[0]], np.uint64))[0] % np.uint64(segments)))
        n = len(segs)
        return pa.RecordBatch.from_arrays([pa.array(segs, pa.int64()), pa.array([ids[0]] * n, pa.int64()), pa.array([*packed, b""], pa.binary()), pa.array([*owners, b""], pa.binary()), pa.array([None] * (n - 1) + [sink.getvalue().to_pybytes()], pa.binary())], names=names)

    def deal(batches):
        shingles, sent = Shingler(words), set()
        for batch in batches:
            ids, all_keys, texts = batch.column(0).to_pylist(), batch.column(1), batch.column(2)
            start, sets, digests, fresh_, held = 0, [], [], [], 0
            for k in range(len(ids) + 1):
                if sets and (k == len(ids) or held >= DEAL_GRAMS or len(sets) == NOBODY):
                    yield parcel(ids[start:k], all_keys.slice(start, k - start), sets, digests, fresh_)
                    start, sets, digests, fresh_, held = k, [], [], [], 0
                if k < len(ids):
                    s = shingles(texts[k].as_py())
                    d = _digest(s)
                    sets.append(s)
                    digests.append(d)
                    fresh_.append(len(s) > 0 and d not in sent)
                    if fresh_[-1]:
                        sent.add(d)
                        held += len(s)

    def meet(key, table):
        bases, passed = table.column("base"), table.column("facts")
        packed = [np.frombuffer(x.as_buffer(), np.uint32) for x in table.column("grams")]
        owners = [np.frombuffer(x.as_buffer(), np.uint16) for x in table.column("owners")]
        grams = np.concatenate(packed)
        by = np.argsort(grams, kind="stable")
        grams = grams[by]
        same = grams[1:] == grams[:-1]
        twice = np.zeros(len(grams), bool)
        twice[by] = np.concatenate([same, [False]]) | np.concatenate([[False], same]) if len(grams) else twice
        out, at = [], 0
        for own in owners:
            own_ = own[twice[at : at + len(own)]]
            at += len(own)
            n = np.bincount(own_[own_ != NOBODY])
            rows = np.flatnonzero(n)
            out.append((rows.astype(np.uint16).tobytes(), n[rows].astype(np.uint32).tobytes()))
        return pa.table({"base": bases, "rows": pa.array([x[0] for x in out], pa.binary()), "n": pa.array([x[1] for x in out], pa.binary()), "facts": passed})

    out = T.StructType([T.StructField("rid", T.LongType()), T.StructField("key", rows.schema["key"].dataType), *[T.StructField(c, T.LongType()) for c in ("n", "cid", "shared")]])

    def total(key, table):
        raw = next(x for x in table.column("facts").to_pylist() if x is not None)
        own = pa.ipc.open_stream(raw).read_all()
        rows = np.concatenate([np.frombuffer(x.as_buffer(), np.uint16) for x in table.column("rows")]).astype(np.int64)
        n = np.concatenate([np.frombuffer(x.as_buffer(), np.uint32) for x in table.column("n")])
        shared = own.column("shared").to_numpy() + np.bincount(rows, n, len(own)).astype(np.int64)
        return pa.table([own.column("at"), own.column("key"), own.column("n"), own.column("cid"), pa.array(shared)], names=[f.name for f in out])

    dealt = rows.mapInArrow(deal, "segment long, base long, grams binary, owners binary, facts binary")
    met = dealt.groupBy("segment").applyInArrow(meet, "base long, rows binary, n binary, facts binary")
    # a batch with nothing to share still hands on its facts; its other rows may be without any
    met = met.where(F.col("facts").isNotNull() | (F.length("rows") > 0))
    return met.groupBy("base").applyInArrow(total, out)


def _thin(sets: DataFrame, percent: int) -> DataFrame:
    """Keep each set's n-grams that another set has, rarest first, and sets with enough of them."""
    grams = sets.select("cid", "n", F.explode("grams").alias("g"))
    seen = grams.groupBy("g").agg(F.count("*").alias("df")).where("df > 1")
    back = grams.join(seen, "g").groupBy("cid", "n").agg(F.sort_array(F.collect_list(F.struct("df", "g"))).alias("x"))
    return back.where(100 * F.size("x") >= percent * F.col("n")).select("cid", "n", F.col("x.g").alias("grams"), F.col("x.df").alias("dfs"))


def size_block(n: Column, percent: int) -> Column:
    """Sets whose sizes admit a link lie in the same block or in neighbouring ones."""
    return F.floor(F.log(n.cast("double")) / F.lit(float(np.log(100 / percent))) + F.lit(1e-9)).cast("int")


def _entries(sets: DataFrame, percent: int) -> DataFrame:
    """Index entries (g, b, cid, n, most): for the rarest n-grams of each set, by blocks of sizes.

    N-grams that no other set has come first in the order and are gone already, but count in
    positions.  A pair whose first common n-gram stands at position p of a set of n shares
    n - p at most, so its partner has ``most`` n-grams at most.  An entry stands in the block
    of its set's size, and in the next one if sets of that size are within ``most``.
    """
    need = F.ceil(F.col("n") * percent / F.lit(100.0))
    gone = F.col("n") - F.size("grams")
    prefix = (F.col("n") - need + 1) - gone
    rows = sets.where(prefix > 0).select("cid", "n", gone.alias("gone"), F.posexplode(F.slice("grams", F.lit(1), prefix.cast("int"))).alias("p", "g"))
    most = F.floor((F.col("n") - F.col("gone") - F.col("p")) * (100 + percent) / F.lit(float(percent)) - F.col("n") + F.lit(1e-6)).cast("long")
    rows = rows.withColumn("most", most).withColumn("b", size_block(F.col("n"), percent))
    larger = size_block(F.greatest("most", F.lit(1)), percent) > F.col("b")
    return rows.select("cid", "g", "n", "most", F.explode(F.when(larger, F.array(F.col("b"), F.col("b") + 1)).otherwise(F.array("b"))).alias("b"))


def overlaps(sets: list[np.ndarray], tally: list[int] | None = None) -> np.ndarray:
    """Overlap of any two sets of distinct n-grams.

    The answers of a set are those of the most similar set answered before, corrected
    through the lists of the n-grams in which the two differ; a set that is like none
    before it is counted through the lists of its own n-grams.  ``tally`` gets the list
    entries read, and those that counting every set by itself would read.
    """
    sizes = np.array([len(s) for s in sets])
    owner = np.repeat(np.arange(len(sets)), sizes)
    _, code, counts = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    by = np.argsort(code, kind="stable")
    listed, first = owner[by], np.concatenate([[0], np.cumsum(counts)])
    bounds = np.concatenate([[0], np.cumsum(sizes)])
    own = [np.sort(code[a:b][counts[code[a:b]] > 1]) for a, b in zip(bounds, bounds[1:])]  # others are in no second set

    def read(codes: np.ndarray) -> np.ndarray:
        n = counts[codes]
        ends = np.cumsum(n)
        if tally is not None:
            tally[0] += int(n.sum())
        at = np.arange(ends[-1] if len(ends) else 0) + np.repeat(first[codes] - (ends - n), n)
        return np.bincount(listed[at], minlength=len(sets))

    if tally is not None:
        tally += [0, 0]
        tally[1] = int(sum(counts[x].sum() for x in own))
    got = np.zeros((len(sets), len(sets)), np.int64)
    answered: list[int] = []
    for x in np.argsort([-len(o) for o in own], kind="stable").tolist():
        like = got[answered, x] if answered else np.zeros(0, np.int64)
        near = answered[int((like / (sizes[answered] + sizes[x] - like)).argmax())] if answered and like.any() else -1
        if near >= 0 and 2 * got[near, x] > max(len(own[x]), len(own[near])):
            mine, theirs = np.setdiff1d(own[x], own[near], True), np.setdiff1d(own[near], own[x], True)
            got[x] = got[near] + read(mine) - read(theirs)
        else:
            got[x] = read(own[x])
        answered.append(x)
    np.fill_diagonal(got, sizes)
    return got


class Forest:
    """Union-find over a block."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, x: int, y: int) -> bool:
        x, y = self.root(x), self.root(y)
        if x != y:
            self.up[max(x, y)] = min(x, y)
        return x != y


def _compare(groups: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) between the sets of each (group, i, e, j): of far block i with those of block j of kind e."""
    import pyarrow as pa

    def run(key, table):
        ids, side = table.column("cid").to_pylist(), np.array(table.column("side").to_pylist())
        sizes = np.array(table.column("n").to_pylist())
        sets = [np.array(x, np.int64) for x in table.column("grams").to_pylist()]
        got = overlaps(sets)
        linked = 100 * got >= percent * (sizes[:, None] + sizes[None, :] - got)
        linked &= (side[:, None] != side[None, :]) if side.any() else True
        forest = Forest(len(ids))
        a, b = np.nonzero(np.triu(linked, 1))
        out = [(ids[x], ids[y]) for x, y in zip(a.tolist(), b.tolist(), strict=True) if forest.join(x, y)]
        return pa.table({"src": pa.array([x for x, _ in out], pa.int64()), "dst": pa.array([y for _, y in out], pa.int64())})

    return groups.groupBy("group", "i", "e", "j").applyInArrow(run, "src long, dst long")


def class_links(sets: DataFrame, percent: int) -> DataFrame:
    """Links (src, dst) that connect the classes as all links between them do.

    ``sets``: cid, n and the distinct n-grams of every class that may link.
    """
    kept = materialise(_thin(sets, percent), "sets")
    entries = materialise(_entries(kept, percent), "entries")
    # an entry whose position admits no partner as small as the smallest set of its list leaves it
    lists = materialise(entries.groupBy("g", "b").agg(F.min("n").alias("least"), F.count("*").alias("n")).where("n > 1"), "lists", None, True)
    n_entries, long = entries.count(), lists.select("g", "b", "n")
    able = attach(entries, lists.select("g", "b", "least"), ["g", "b"], long, n_entries, F.col("cid")).where("most >= least").select("g", "b", "cid")
    able = materialise(able, "admitted", None, True)
    release(entries)
    heads = able.groupBy("g", "b").agg(F.min("cid").alias("head"), F.max("cid").alias("last")).where("head < last").drop("last")
    met = attach(able, heads, ["g", "b"], long, n_entries, F.col("cid")).where("cid <> head").select(F.col("cid").alias("src"), F.col("head").alias("dst")).distinct()
    groups = materialise(star_components(met, serial_below=SERIAL_EDGES), "groups", None, True).withColumnRenamed("cc", "group")
    release(able)
    release(lists)
    members = kept.join(groups, kept["cid"] == groups["id"]).drop("id")
    members = members.select("group", "cid", "n", "grams", (F.aggregate("dfs", F.lit(0).cast("double"), lambda a, x: a + x) / F.size("dfs")).alias("central"))
    # the most central set of each group leads; who links with it is settled
    lead = materialise(members.groupBy("group").agg(F.max_by(F.struct("cid", F.col("n").alias("ln"), F.col("grams").alias("lg")), F.struct("central", "cid")).alias("x"), F.count("*").alias("size")).select("group", "size", "x.*").withColumnRenamed("cid", "lead"), "leaders")
    total = groups.count()
    both = F.size(F.array_intersect("grams", "lg"))
    flat = attach(members.drop("central"), lead.drop("size"), "group", lead.select("group", F.col("size").alias("n")), total, F.col("cid"))
    flat = flat.withColumn("both", both).withColumn("near", (F.col("cid") == F.col("lead")) | (100 * F.col("both") >= percent * (F.col("n") + F.col("ln") - F.col("both"))))
    flat = materialise(flat.drop("lg", "ln").withColumn("extra", F.col("n") - F.col("both")), "members")
    direct = flat.where("near AND cid <> lead").select(F.col("cid").alias("src"), F.col("lead").alias("dst"))
    release(kept)
    release(lead)
    # what the leader does not settle: far sets among themselves, and with those near the leader
    counts = flat.where("cid <> lead").groupBy("group").agg(F.count_if(~F.col("near")).alias("far"), F.count("*").alias("n")).where("far > 0")
    counts = materialise(counts, "counts", None, True)
    sized = counts.select("group", "n")
    far = attach(flat.where("NOT near").select("group", "cid", "n", "grams", "both"), counts.select("group", "far"), "group", sized, total, F.col("cid"))
    far = far.withColumn("nf", F.ceil(F.col("far") / BLOCK)).withColumn("i", F.pmod(F.xxhash64("cid"), F.col("nf"))).drop("far")
    far = materialise(far, "far", None, True)
    # near sets by how much they hold beyond the leader; a far set x shares with near set y at most
    # what it shares with the leader and what y holds beyond it
    near = flat.where("near AND cid <> lead").withColumn("e", F.floor(F.log2(F.col("extra") + 1.0)).cast("int"))
    per = near.groupBy("group", "e").agg(F.ceil(F.count("*") / BLOCK).alias("nb"), F.max("extra").alias("extra_most"), F.min("n").alias("n_least"))
    per = materialise(per.join(sized.select("group"), "group", "leftsemi"), "near", None, True)
    slots = per.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nb") - 1)))
    may = (100 + percent) * (F.col("both") + F.col("extra_most")) >= percent * (F.col("n") + F.col("n_least"))

    def ask(*columns: str) -> DataFrame:
        return attach(far.select("group", "cid", "n", "both", "i", *columns), slots, "group", sized, total, F.col("cid")).where(may)

    asking = ask("grams").select("group", "cid", "n", "grams", "i", "e", "j", F.lit(1).alias("side"))
    pairs = materialise(ask().select("group", "i", "e", "j").distinct(), "pairs", None, True)
    blocks = per.groupBy("group").agg(F.map_from_entries(F.collect_list(F.struct("e", "nb"))).alias("nbs"))  # an entry a power of two
    placed = attach(near, blocks, "group", sized, total, F.col("cid")).withColumn("j", F.pmod(F.xxhash64("cid"), F.col("nbs")[F.col("e")]))
    answering = placed.join(pairs, ["group", "e", "j"]).select("group", "cid", "n", "grams", "i", "e", "j", F.lit(0).alias("side"))
    # far blocks pair among themselves (i <= j), under e = -1
    k = F.explode(F.transform(F.sequence(F.lit(0).cast("long"), F.col("nf") - 1), lambda k: F.struct(F.least(k, F.col("i")).alias("a"), F.greatest(k, F.col("i")).alias("j"), (k < F.col("i")).cast("int").alias("side"))))
    among = far.select("group", "cid", "n", "grams", k.alias("x")).select("group", "cid", "n", "grams", F.col("x.a").alias("i"), F.lit(-1).alias("e"), F.col("x.j").alias("j"), F.col("x.side").alias("side"))
    return direct.union(_compare(asking.union(answering).union(among), percent))


def groups(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, key: str = "doc_id", text: str = "text", rid: str | None = None) -> DataFrame:
    """rid, key, n_shingles, cid (class), component_id and kept of every row.

    rid is the row's number, taken from the column of that name if one is given;
    one row of each group is kept.
    """
    if rid is None:
        rid = fresh(docs, "rid")
        docs = numbered(docs.select(key, text), rid)
    n_docs = docs.count()
    rows = materialise(classes(docs, words, key, text, n_docs, rid), "classes")
    able = rows.where(F.col("n") > 0).where(100 * F.col("shared") >= percent * F.col("n"))
    wanted = materialise(able.groupBy("cid").agg(F.min("key").alias("_key")), "wanted", None, True)
    # texts stay where they are: a bitmap of the wanted keys is sent to them instead
    sets = described(docs, words, key, text, True, marks(wanted, "_key"), rid).select("cid", "n", "grams").join(wanted.select("cid"), "cid").dropDuplicates(["cid"])
    sets = materialise(sets, "able")
    linked = materialise(class_links(sets, percent), "links")
    release(sets)
    comp = star_components(linked, serial_below=SERIAL_EDGES)
    # a class of equal rows, and a group of classes, may hold any share of all rows
    row = F.struct(F.col("key").isNull().alias("none"), "key", "rid")
    per_class = materialise(rows.where(F.col("n") > 0).groupBy("cid").agg(F.min(row).alias("own"), F.count("*").alias("size")), "sizes", None, True)
    linked_classes = materialise(per_class.join(comp, per_class["cid"] == comp["id"]).select("cid", "own", F.col("cc").alias("group")), "linked", None, True)
    per_group = linked_classes.groupBy("group").agg(F.min("own").alias("first"), F.count("*").alias("n"))
    firsts = attach(linked_classes.select("cid", "group"), per_group.select("group", "first"), "group", per_group.select("group", "n"), n_docs, F.col("cid")).select("cid", "first")
    named = per_class.join(firsts, "cid", "left").select("cid", F.coalesce("first", "own").alias("first"))
    out = attach(rows.drop("shared"), named, "cid", per_class.select("cid", F.col("size").alias("n")), n_docs, F.col("rid"), "left")
    kept = F.coalesce(F.col("rid") == F.col("first.rid"), F.lit(True))
    return out.select("rid", F.col("key").alias(key), F.col("n").alias("n_shingles"), "cid", F.when(F.col("first").isNull(), F.col("key")).otherwise(F.col("first.key")).alias("component_id"), kept.alias("kept"))


def one_of_each(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with one row of each group, that of its smallest key."""
    rid = fresh(docs, "rid")
    rows = numbered(docs, rid)
    kept = groups(rows, words, percent, key, text, rid).where("kept").select(F.col("rid").alias(rid))
    return rows.join(kept, rid, "leftsemi").select(*docs.columns)


def op10(spark, sf_dir: str) -> DataFrame:
    return groups(spark.read.parquet(f"{sf_dir}/documents.parquet"), words=3, percent=90).drop("rid", "cid", "kept")
