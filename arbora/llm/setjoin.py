"""Near duplicates by exact n-gram Jaccard join with set-relation skipping.

A document's set holds its distinct 4-word shingles as 64-bit hashes; equal sets are one node from
the start.  A link needs 100 |A & B| >= percent |A | B|.

Index: shingles are ordered rare first by a hashed table of how many sets hold them (counted over
all documents), and each set enters the lists of its first n - ceil(percent n / 100) + 1 shingles
only, so linked sets meet in a list.  List entries carry set size and position, in that order:
whole blocks of a list are skipped when no size or position in them can still reach the overlap.
Passages of many documents are at the end of the order and enter no list.

Answers: every set is compared with the leader of one of its lists first.  A leader's answers, the
overlaps of the sets around it, then give those of its partners: with o(A, L) and o(B, L) known,
o(A, B) is at least o(A, L) + o(B, L) - |L| and at most the smaller of the two plus what the
smaller rest outside L can add.  Pairs that these bounds decide, either way, are never compared;
only the others are.  The query needs components alone, so pairs inside a known component are
never made, and a few more turns with other leaders come before what is left is compared in full.

Hot groups: a shingle of very many sets deals its entries out by a hash of the set; leaders are
joined to entries by a join that splits skewed lists; a long list is compared in pairs of blocks; a
comparison meets at one set's home, salted where it has many partners.  The sets that lists name
are made once, from the texts of their representatives.  Components come from repeated joins of
labels (frames.connected).

Defined cases: null or empty text has no set, links with nothing and is its own component; fewer
than four words are one shingle; a very long text is one set like any other; rows that share a
doc_id are documents of their own with the same id; rows without id link like any other and get
the least id that their component has, null if none; an empty table gives no rows; other columns
are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import text as T
from .frames import connected, cuts, free_name, range_bits, settle, sum_arrays, table, text_bytes, text_key

SHINGLE = 4
PERCENT = 85
TABLE_BITS, TABLE_BLOCKS = 20, 16
FLUSH = 1 << 19
RANGE_BYTES = 16 << 20
#: Turns in which each set meets one partner, before what is left is compared in full.
TURNS = 4
#: Frames of up to so many bytes are broadcast, larger ones meet by a shuffle.
BROADCAST_BYTES = 8 << 20
#: A slot this many steps above the usual one (four times its count) and of this rank (1024 sets) may hold a hot token.
HOT_STEPS, HOT_RANK = 16, 80
#: Entries of a block of a list; longer lists are compared in pairs of such blocks.
BLOCK = 1024


def shingle_sets(column: pa.Array, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of all texts, by text and then by value, and the texts' offsets."""
    words = T.find_words(*T.buffer(column), T.SPACE, lower=True)
    starts = T.valid(words.first, k)
    h, d = T.grams(words.hash, k)[starts], np.searchsorted(words.first, starts, "right") - 1
    counts = words.counts
    for c in range(1, k):
        few = np.flatnonzero(counts == c)
        if len(few):
            h = np.concatenate([h, T.grams(words.hash, c)[words.first[few]]])
            d = np.concatenate([d, few])
    order = np.lexsort((h, d))
    h, d = h[order], d[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (d[1:] != d[:-1])
    h, d = h[new], d[new]
    return h, np.searchsorted(d, np.arange(len(counts) + 1))


def signatures(h: np.ndarray, first: np.ndarray) -> np.ndarray:
    """A hash of each set that does not depend on order; 0 for an empty one."""
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(T.mix(h, 99))))
    n = np.diff(first)
    out = T.mix(sums[first[1:]] - sums[first[:-1]], 7) ^ T.mix(n.astype(np.uint64), 8)
    out[n == 0] = 0
    return out.view(np.int64)


def _slots(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - TABLE_BITS)).astype(np.int64)


def facts(docs: DataFrame) -> DataFrame:
    """doc_id, key, n, sig of every row; rows with data hold a task's counts for the hashed table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << TABLE_BITS, np.int32)
        names = ["doc_id", "key", "n", "sig", "data"]
        for batch in batches:
            for part in T.chunks(batch):
                h, first = shingle_sets(part.column(2))
                counts += np.bincount(_slots(h), minlength=1 << TABLE_BITS).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(np.diff(first), pa.int64()), pa.array(signatures(h, first)), pa.nulls(part.num_rows, pa.binary())], names=names)
        if counts.any():  # n numbers the blocks of the table
            blocks = np.split(counts, TABLE_BLOCKS)
            none = pa.nulls(TABLE_BLOCKS, pa.int64())
            yield pa.RecordBatch.from_arrays([none, none, pa.array(range(TABLE_BLOCKS), pa.int64()), none, pa.array([x.tobytes() for x in blocks], pa.binary())], names=names)

    return docs.select("doc_id", text_key().alias("key"), "text").mapInArrow(run, "doc_id long, key long, n long, sig long, data binary")


def ranks(counts: np.ndarray) -> np.ndarray:
    """A byte for each slot: eight steps to a doubling of its count."""
    return np.minimum(8 * np.log2(counts + 1.0), 255).astype(np.uint8)


def posting_runs(docs: DataFrame, slots, hot: int, bits: int, percent: int) -> DataFrame:
    """range, and sorted runs of tokens with the signature, size and position of their sets.

    A set stands once in a run however many documents of the run have it.  Tokens of slots above
    rank `hot` go to ranges of their own, behind the others, by a hash of the set.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank = slots.value
        held: list[tuple[np.ndarray, ...]] = []
        seen: set[int] = set()
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            every = [np.concatenate([x[i] for x in held]) for i in range(4)]
            many = rank[_slots(every[0])] > hot
            for own, key, offset in ((~many, every[0], 0), (many, T.mix(every[1].view(np.uint64), 41), 1 << bits)):
                token, sig, n, pos = (x[own] for x in every)
                order = np.argsort(key[own], kind="stable")
                at = cuts(key[own][order], bits).tolist()
                spans = [(r, a, b) for r, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True)) if b > a]
                yield pa.RecordBatch.from_arrays([pa.array([r + offset for r, _, _ in spans], pa.int32()), *(pa.array([x[order][a:b].tobytes() for _, a, b in spans], pa.binary()) for x in (token, sig, n, pos))], names=["range", "token", "sig", "n", "pos"])

        for batch in batches:
            for part in T.chunks(batch):
                h, first = shingle_sets(part.column(0))
                sig, n = signatures(h, first), np.diff(first)
                fresh = np.zeros(len(n), bool)
                for d, s in enumerate(sig.tolist()):
                    if n[d] and s not in seen:
                        seen.add(s)
                        fresh[d] = True
                d = np.repeat(np.arange(len(n)), n)
                h, d = h[fresh[d]], d[fresh[d]]
                order = np.lexsort((h, rank[_slots(h)], d))
                h, d = h[order], d[order]
                own = np.where(fresh, n, 0)
                pos = np.arange(len(h)) - np.repeat(np.cumsum(own) - own, own)
                keep = pos < (n - (n * percent + 99) // 100 + 1)[d]
                held.append((h[keep], sig[d[keep]], n[d[keep]].astype(np.int32), pos[keep].astype(np.int32)))
                size += int(keep.sum())
                if size >= FLUSH:
                    yield from flush()
                    held, size = [], 0
                    seen.clear()
        if size:
            yield from flush()

    return docs.select("text").mapInArrow(run, "range int, token binary, sig binary, n binary, pos binary")


def _with_partner(token: np.ndarray, n: np.ndarray, pos: np.ndarray, percent: int) -> np.ndarray:
    """Entries that size and position let reach the overlap with some entry of their list.

    Compared at every distance within the list up to 64; longer lists keep what is left over.
    """
    out = np.zeros(len(token), bool)
    n = n.astype(np.int64)
    left = n - pos
    for step in range(1, 65):
        if step >= len(token):
            break
        same = np.flatnonzero(token[step:] == token[:-step])
        if not len(same):
            return out
        a, b = same, same + step
        ok = 100 * np.minimum(n[a], n[b]) >= percent * np.maximum(n[a], n[b])
        ok &= np.minimum(left[a], left[b]) * (100 + percent) >= percent * (n[a] + n[b])
        out[a[ok]] = out[b[ok]] = True
    begin = np.flatnonzero(np.append(True, token[1:] != token[:-1]))
    size = np.diff(np.append(begin, len(token)))
    return out | np.repeat(size > 64, size)


def shared_lists(runs: DataFrame, bits: int, percent: int) -> DataFrame:
    """list, sig, n, pos: the entries of all lists that hold more than one set.

    A range of hot tokens holds parts of lists, so all its entries stay.
    """

    def merge(group: pa.Table) -> pa.Table:
        token, sig, n, pos = (np.concatenate([np.frombuffer(x, kind) for x in group.column(name).to_pylist()]) for name, kind in (("token", np.uint64), ("sig", np.int64), ("n", np.int32), ("pos", np.int32)))
        order = np.lexsort((sig, token))
        token, sig, n, pos = token[order], sig[order], n[order], pos[order]
        keep = np.ones(len(token), bool)
        keep[1:] = (token[1:] != token[:-1]) | (sig[1:] != sig[:-1])
        token, sig, n, pos = token[keep], sig[keep], n[keep], pos[keep]
        if group.column("range")[0].as_py() < 1 << bits:
            same = np.zeros(len(token) + 1, bool)
            same[1:-1] = token[1:] == token[:-1]
            keep = np.flatnonzero(same[1:] | same[:-1])
            token, sig, n, pos = token[keep], sig[keep], n[keep], pos[keep]
            keep = _with_partner(token, n, pos, percent)
            token, sig, n, pos = token[keep], sig[keep], n[keep], pos[keep]
        return pa.table({"list": pa.array(token.view(np.int64)), "sig": pa.array(sig), "n": pa.array(n), "pos": pa.array(pos)})

    return runs.groupBy("range").applyInArrow(merge, "list long, sig long, n int, pos int")


def _reach(percent: int, n: str = "n", pos: str = "pos", n2: str = "n2", pos2: str = "pos2") -> Column:
    """Whether sizes and positions in a list let two sets reach the overlap."""
    size = F.expr(f"100L * least({n}, {n2}) >= {percent}L * greatest({n}, {n2})")
    return size & F.expr(f"least({n} - {pos}, {n2} - {pos2}) * {100 + percent}L >= {percent}L * ({n} + {n2})")


def _rank(turn: int) -> Column:
    return F.struct((F.col("pos") if turn % 2 == 0 else F.lit(0)).alias("pos"), F.xxhash64(F.col("sig"), F.lit(100 + turn)).alias("h"))


def chosen_pairs(lists: DataFrame, percent: int, turn: int) -> DataFrame:
    """a, b: for each set b one partner of another component, the leader of one of its lists.

    In even turns that is the set of the least position: one without rare shingles of its own,
    which a group's copies surround.  In odd turns a hash decides.  The same few sets lead most
    lists of a group, so links make stars, not chains.
    """
    lead = lists.groupBy("list").agg(F.min(F.struct(_rank(turn).alias("o"), F.col("sig").alias("a"), F.col("n").alias("n2"), F.col("pos").alias("pos2"), F.col("label").alias("label2"))).alias("p")).select("list", "p.*")
    met = lists.join(lead, "list").where((F.col("label") != F.col("label2")) & _reach(percent))
    return met.groupBy(F.col("sig").alias("b")).agg(F.min(F.struct("o", "a")).alias("p")).select("p.a", "b")


def cross_pairs(lists: DataFrame, percent: int) -> DataFrame:
    """a, b, sure: all pairs of a list whose components differ and which nothing known rules out.

    lists has list, sig, n, pos, label, common (overlap with the list's leader, null if unknown)
    and n_lead (its size).  `sure` pairs are links by what is known.  Lists of more than BLOCK
    entries are dealt out in pairs of blocks, so no list is one task's.
    """
    stats = lists.groupBy("list").agg(F.count("*").alias("size"), F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high").select("list", F.floor((F.col("size") + BLOCK - 1) / BLOCK).cast("int").alias("g"))
    mixed = lists.join(stats, "list").withColumn("own", F.when(F.col("g") > 1, F.pmod(F.xxhash64("sig"), F.col("g")).cast("int")).otherwise(0))
    dealt = mixed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
    blocks = dealt.select("list", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own", "n", "pos", "sig", "label", F.coalesce("common", F.lit(-1)).cast("long").alias("common"), F.coalesce("n_lead", F.lit(0)).cast("long").alias("n_lead"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tail: list[np.ndarray] | None = None
        for batch in batches:
            found = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(batch.num_columns)]
            if tail is not None:
                found = [np.concatenate(x) for x in zip(tail, found, strict=True)]
            if not len(found[0]):
                continue
            new = np.flatnonzero((found[0][1:] != found[0][:-1]) | (found[1][1:] != found[1][:-1]) | (found[2][1:] != found[2][:-1]))
            cut = int(new[-1]) + 1 if len(new) else 0
            tail = [x[cut:] for x in found]
            yield from _block_pairs([x[:cut] for x in found], percent)
        if tail is not None:
            yield from _block_pairs(tail, percent)

    made = blocks.repartition("list", "x", "y").sortWithinPartitions("list", "x", "y", "n", "pos").mapInArrow(run, "a long, b long, sure boolean")
    return made.groupBy("a", "b").agg(F.max("sure").alias("sure"))


def _block_pairs(columns: list[np.ndarray], percent: int, block: int = 512) -> Iterator[pa.RecordBatch]:
    lists, x, y, own, n, pos, sig, label, common, lead = columns
    if not len(lists):
        return
    n = n.astype(np.int64)
    new = (lists[1:] != lists[:-1]) | (x[1:] != x[:-1]) | (y[1:] != y[:-1])
    starts = np.flatnonzero(np.append(True, new)).tolist()
    out: list[np.ndarray] = []
    size = 0
    for low, high in zip(starts, [*starts[1:], len(lists)], strict=True):
        if (label[low:high] == label[low]).all():
            continue
        for a in range(low, high, block):
            mine = slice(a, min(a + block, high))
            # blocks are in order of size: skip to what is large enough and stop where it is too large
            end = low + int(np.searchsorted(n[low:high], int(n[mine][-1] * 100 // percent), "right"))
            for b in range(a, end, block):
                other = slice(b, min(b + block, end))
                left, right = n[mine] - pos[mine], n[other] - pos[other]
                if min(left.max(), right.max()) * (100 + percent) < percent * (int(n[mine][0]) + int(n[other][0])):
                    continue
                ok = label[mine][:, None] != label[other][None, :]
                if a == b:
                    ok = np.triu(ok, 1)
                if x[low] != y[low]:  # pairs within one of two blocks are made elsewhere
                    ok &= own[mine][:, None] != own[other][None, :]
                need = percent * (n[mine][:, None] + n[other][None, :])  # times 100 + percent, of the overlap
                ok &= 100 * n[mine][:, None] >= percent * n[other][None, :]
                ok &= np.minimum(left[:, None], right[None, :]) * (100 + percent) >= need
                i, j = np.nonzero(ok)
                if not len(i):
                    continue
                i, j, need = i + a, j + b, need[i, j]
                known = (common[i] >= 0) & (common[j] >= 0)
                most = np.minimum(common[i], common[j]) + np.minimum(n[i] - common[i], n[j] - common[j])
                keep = ~known | (most * (100 + percent) >= need)
                sure = known & ((common[i] + common[j] - lead[i]) * (100 + percent) >= need)
                out.append(np.stack([np.minimum(sig[i], sig[j])[keep], np.maximum(sig[i], sig[j])[keep], sure[keep]], 1))
                size += int(keep.sum())
                if size > 200_000:
                    yield _pair_batch(out)
                    out, size = [], 0
    if out:
        yield _pair_batch(out)


def _pair_batch(out: list[np.ndarray]) -> pa.RecordBatch:
    rows = np.unique(np.concatenate(out), axis=0)
    return pa.RecordBatch.from_arrays([pa.array(rows[:, 0]), pa.array(rows[:, 1]), pa.array(rows[:, 2] > 0)], names=["a", "b", "sure"])


def stored_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """sig, items: the sets that lists name, made once from the texts of their representatives.

    wanted has sig, doc_id and key of each.
    """

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            for part in T.chunks(batch):
                h, at = shingle_sets(part.column(0))
                sig = signatures(h, at).tolist()
                # a hash of the text may agree by chance; repeated rows count once
                right = [d for d, (s, want) in enumerate(zip(sig, part.column(1).to_pylist(), strict=True)) if s == want and s not in seen and not seen.add(s)]
                if right:
                    yield pa.RecordBatch.from_arrays([pa.array([sig[d] for d in right], pa.int64()), pa.array([h[at[d] : at[d + 1]].tobytes() for d in right], pa.binary())], names=["sig", "items"])

    wanted = wanted.toDF("sig", "_id", "_key")
    small = 32 * wanted.count() <= BROADCAST_BYTES
    rows = docs.withColumn("key", text_key()).join(F.broadcast(wanted) if small else wanted, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("key") == F.col("_key")))
    return rows.select("text", "sig").mapInArrow(build, "sig long, items binary")


def routes(pairs: DataFrame, group: int = 4096) -> DataFrame:
    """sig, homes: which set goes where.

    A pair meets at home (a, salt); b goes to one salt of a, a itself to all of them, and there is
    one salt for each `group` partners, so no set draws all its partners to one place.
    """
    many = pairs.groupBy("a").agg((F.floor(F.count("*") / group) + 1).cast("int").alias("salts"))
    salted = pairs.join(many, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.col("salts")).cast("int").alias("salt"))
    own = many.select(F.col("a").alias("sig"), F.col("a").alias("home"), F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"))
    both = salted.select(F.col("b").alias("sig"), F.col("a").alias("home"), "salt").unionByName(own)
    return both.groupBy("sig").agg(F.collect_list(F.struct("home", "salt")).alias("homes"))


def overlaps(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """a, b, common, n_a, n_b of the pairs."""

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, mine = None, np.zeros(0, np.uint64)
        previous = None
        for batch in batches:
            rows = []
            for home, salt, sig, items in zip(*(batch.column(i).to_pylist() for i in range(3)), batch.column(3), strict=True):
                theirs = np.frombuffer(items.as_buffer(), np.uint64)
                if sig == home:
                    at, mine, previous = (home, salt), theirs.copy(), None
                elif at == (home, salt) and sig != previous:  # the same set of two tasks stands side by side
                    both = np.concatenate([mine, theirs])
                    both.sort(kind="stable")
                    rows.append((home, sig, int((both[1:] == both[:-1]).sum()), len(mine), len(theirs)))
                    previous = sig
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=["a", "b", "common", "n_a", "n_b"])

    sent = settle(routes(pairs), "set-routes")
    size = sent.agg(F.sum(16 + 16 * F.size("homes")).alias("n")).first()["n"] or 0
    rows = sets.join(F.broadcast(sent) if size <= BROADCAST_BYTES else sent, "sig").select(F.explode("homes").alias("h"), "sig", "items")
    ordered = rows.select("h.home", "h.salt", "sig", "items", (F.col("sig") != F.col("h.home")).alias("other")).repartition("home", "salt").sortWithinPartitions("home", "salt", "other", "sig")
    return ordered.select("home", "salt", "sig", "items").mapInArrow(meet, "a long, b long, common long, n_a long, n_b long")


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def _linked(percent: int) -> Column:
    return 100 * F.col("common") >= percent * (F.col("n_a") + F.col("n_b") - F.col("common"))


def _listed(docs: DataFrame, percent: int) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Rows with their sets' signatures, prefix lists of the distinct sets, each set's first row, and the sets in lists."""
    spark = docs.sparkSession
    every = settle(facts(docs), "set-facts")
    blocks = sum_arrays(every.where("data is not null").select(F.col("n").cast("int").alias("block"), "data"), np.int32, TABLE_BLOCKS, ranks)
    found = np.concatenate([blocks[i] for i in range(TABLE_BLOCKS)]) if blocks else np.zeros(1 << TABLE_BITS, np.uint8)
    hot = max(int(np.median(found)) + HOT_STEPS, HOT_RANK)
    slots = spark.sparkContext.broadcast(found)
    rows = every.where("data is null").select("doc_id", "key", "n", "sig")
    n_ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-text_bytes(docs) * 6 // (10 * RANGE_BYTES)))
    bits = range_bits(n_ranges)
    lists = settle(shared_lists(posting_runs(docs, slots, hot, bits, percent), bits, percent), "set-lists")
    slots.unpersist()
    least = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "key"))
    first = settle(rows.where("n > 0").groupBy("sig").agg(least.alias("f")).select("sig", "f.no_id", "f.doc_id", "f.key"), "set-first")
    named = lists.select("sig").distinct()
    sets = settle(stored_sets(docs, settle(first.join(named, "sig", "left_semi").select("sig", "doc_id", "key"), "set-named")), "set-store")
    return rows, lists, first, sets


def _with_answers(lists: DataFrame, answers: DataFrame) -> DataFrame:
    """The lists with each entry's overlap with its list's leader, where that is known, and the leader's size."""
    lead = lists.groupBy("list").agg(F.min(F.struct(_rank(0).alias("o"), "sig", "n")).alias("p")).select("list", F.col("p.sig").alias("lead"), F.col("p.n").alias("n_lead"))
    known = answers.select(F.col("a").alias("lead"), F.col("b").alias("sig"), "common").dropDuplicates(["lead", "sig"])
    own = F.when(F.col("sig") == F.col("lead"), F.col("n").cast("long")).otherwise(F.col("common"))
    return lists.join(lead, "list").join(known, ["lead", "sig"], "left").select("list", "sig", "n", "pos", "label", own.alias("common"), "n_lead")


def jaccard_links(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """a, b, derived: every link between different sets, each set by the least doc_id that has it.

    `derived` links follow from the answers of a leader, without a comparison.  All links of a
    group are made, also inside a component: as many as its square at worst.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    _, lists, first, sets = _listed(docs, percent)
    apart = lists.withColumn("label", F.col("sig"))
    answers = settle(overlaps(settle(chosen_pairs(apart, percent, 0), "set-pairs"), sets), "set-turn-0")
    done = answers.select("a", "b")
    pairs = settle(cross_pairs(_with_answers(apart, answers), percent).join(_ordered(done), ["a", "b"], "left_anti"), "set-pairs")
    compared = overlaps(pairs.where("not sure").select("a", "b"), sets).unionByName(answers).where(_linked(percent))
    links = _ordered(compared).withColumn("derived", F.lit(False)).unionByName(pairs.where("sure").select("a", "b", F.lit(True).alias("derived")))
    of = lambda side: first.select(F.col("sig").alias(side), F.col("doc_id").alias(f"doc_{side}"))
    return links.join(of("a"), "a").join(of("b"), "b").select(F.col("doc_a").alias("a"), F.col("doc_b").alias("b"), "derived")


def _components(docs: DataFrame, percent: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Rows with signatures, first rows of the sets, and group, no_id, doc_id, key (first row of all) of each linked set."""
    rows, lists, first, sets = _listed(docs, percent)
    linked = _linked(percent)
    labelled = lambda labels: settle(lists.join(labels.select(F.col("node").alias("sig"), "label"), "sig", "left").select("list", "sig", "n", "pos", F.coalesce("label", "sig").alias("label")), "set-known")
    known, done, turns = lists.withColumn("label", F.col("sig")), None, []
    for turn in range(TURNS):
        pairs = chosen_pairs(known, percent, turn)
        if done is not None:
            pairs = pairs.withColumns({"x": F.least("a", "b"), "y": F.greatest("a", "b")}).join(done.toDF("x", "y"), ["x", "y"], "left_anti").select("a", "b")
        turns.append(settle(overlaps(settle(pairs, "set-pairs"), sets), f"set-turn-{turn}"))
        every_turn = reduce(DataFrame.unionByName, turns)
        done = _ordered(every_turn).distinct()
        if turns[-1].where(linked).isEmpty():
            if turn:
                break
            continue
        # a label only spares comparisons, so it need not be the component's last one here
        known = labelled(connected(every_turn.where(linked).select("a", "b"), steps=1))
    if not every_turn.where(linked).isEmpty():
        known = labelled(connected(every_turn.where(linked).select("a", "b")))
    crossed = settle(cross_pairs(_with_answers(known, turns[0]), percent).join(done, ["a", "b"], "left_anti"), "set-pairs")
    more = overlaps(crossed.where("not sure").select("a", "b"), sets)
    links = _ordered(every_turn.unionByName(more).where(linked)).unionByName(crossed.where("sure").select("a", "b"))
    groups = connected(settle(links.distinct(), "set-links")).select(F.col("node").alias("sig"), F.col("label").alias("group")).join(first, "sig")
    least = groups.groupBy("group").agg(F.min(F.struct("no_id", "doc_id", "key")).alias("f")).select("group", "f.*")
    return rows, first, settle(groups.select("sig", "group").join(least, "group"), "set-components")


def jaccard_components(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id for every row; pairs inside a known component are not compared."""
    rows, first, groups = _components(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), percent)
    of_set = first.select("sig", F.col("doc_id").alias("own")).join(groups.select("sig", F.col("doc_id").alias("group_id")), "sig", "left").select("sig", F.coalesce("group_id", "own").alias("component"))
    out = rows.join(of_set, (rows["sig"] == of_set["sig"]) & (rows["n"] > 0), "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """One document of each component (the least id), columns as they were.

    Rows without id and texts without words stay; rows that agree in id and text are one document.
    """
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows, first, groups = _components(own, percent)
    heads = first.join(groups.select("sig", F.struct("doc_id", "key").alias("head")), "sig", "left").select("sig", F.coalesce("head", F.struct("doc_id", "key")).alias("head"))
    found = rows.where("n > 0 and doc_id is not null").join(heads, "sig").select("doc_id", "key", F.struct("doc_id", "key").eqNullSafe(F.col("head")).alias("stays"))
    found = settle(found, "set-kept")
    gone = found.where("not stays").select(F.col("doc_id").alias("_id"), F.col("key").alias("_key")).distinct()
    key = free_name(docs.columns, "_text_key")
    marked = docs.withColumn(key, text_key())
    kept = marked.join(gone, (marked["doc_id"].cast("long") == gone["_id"]) & (marked[key] == gone["_key"]), "left_anti")
    if not found.where("stays").groupBy("doc_id", "key").count().where("count > 1").isEmpty():
        again = kept["doc_id"].isNotNull() & (F.length(F.btrim(F.coalesce("text", F.lit("")), F.lit(" \t\n\x0b\x0c\r"))) > 0)
        kept = kept.where(again).dropDuplicates(["doc_id", key]).unionByName(kept.where(~again))
    return kept.select(*docs.columns)


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")
