"""Near copies by Order MinHash, verified by banded alignment.

Words make shingles of ``K`` words, each labelled with how often it occurred before in the
text.  For each of ``SKETCHES`` hash functions the ``L`` smallest labelled shingles are
kept in the order of the text, so equal sketches tell of a small edit distance rather than
of equal sets.  Equal texts are one class from the start.  Texts with a sketch in common
(a bucket) are candidates: they are aligned within a band of ``1 - SIMILARITY`` of the
longer text's words, word by word, and linked when the edit distance fits in it.

What a bucket misses.  Where each word of a text is changed with probability 0.2, a shingle
of K words survives with 0.8**5 = 0.33, a sketch of two is common with (0.33 / (2 - 0.33))**2
= 0.04, and 96 sketches are all missed with 0.96**96 = 2 %.  At 0.15 it is 0.04 %.  Edits that stand together change fewer shingles and are missed less.

Every pair of a bucket ends in one class or is compared; no partner is left out:

* a bucket's lead is its smallest member, one order for all buckets, so that a group of
  copies has few leads; each text is first aligned with the least of its leads;
* then with its other leads, where the links found so far do not join the two;
* then, in each bucket that holds several classes, the members outside its largest class
  are compared with all members in blocks, by length, by counts of their words and
  pairs of words in ``BINS`` bins and then by their words one by one, all of which bound the
  distance from below; what the bounds leave, of different classes, is aligned: one pair of
  any two classes, then, where those two are still apart, their other pairs.

So a bucket of one class costs n pairs, one with m members outside its largest class m times
n comparisons of small counts inside its blocks, and few rows leave them.

Defined results: a null text has no words; texts of equal words are one class; texts of
fewer than K words are linked only to equals; rows of one id are one document, linked by
any of their texts; a row without an id joins the class of an equal text, else its class is
null; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch
from .graph import components

K, L, SKETCHES = 5, 2, 96
SIMILARITY = 0.8
#: Members of a bucket that meet one copy of a lead's text; larger buckets are dealt over cells.
CELL = 256
#: Members of a block of a bucket and their words, at most about, and bins of counts of words and of pairs of words.
MEMBERS, WORDS, BINS = 2048, 1 << 21, 256
_MIX = np.random.RandomState(20240229).randint(1, 1 << 32, size=(2, SKETCHES, 1), dtype=np.int64).astype(np.uint32) | np.uint32(1)
#: Numbers in a block of hashes, words whose ids a task remembers, and texts whose words are compared at once.
BLOCK, NAMES, FEW = 1 << 18, 1 << 18, 256


def word_ids(text: str | None) -> np.ndarray:
    """64-bit ids of the words, for sketching only."""
    return _ids((text or "").encode().split())


class _Names(dict):
    """Ids of the words met so far; a task forgets them when there are too many."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) >= NAMES:
            self.clear()
        self[word] = out = xxhash.xxh3_64_intdigest(word)
        return out


_names = _Names()


def _ids(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(_names.__getitem__, words), dtype=np.uint64, count=len(words))


def labelled(ids: np.ndarray, k: int = K) -> np.ndarray:
    """Hashes of the k-word shingles with their occurrence numbers, in text order."""
    n = len(ids) - k + 1
    if n < 1:
        return np.zeros(0, np.uint64)
    h = np.zeros(n, np.uint64)
    for i in range(k):
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + ids[i : i + n]
    order = np.argsort(h, kind="stable")
    sorted_ = h[order]
    first = np.concatenate([[True], sorted_[1:] != sorted_[:-1]])
    starts = np.maximum.accumulate(np.where(first, np.arange(n), 0))
    number = np.empty(n, np.uint64)
    number[order] = (np.arange(n) - starts).astype(np.uint64)
    return h + number * np.uint64(0xD6E8FEB86659FD93)


def sketches(ids: np.ndarray) -> list[int]:
    """One signed 64-bit bucket per hash function; none for short texts.

    Hashes are mixed in blocks of ``BLOCK`` numbers; of each block its ``L`` least places go
    on, so a text of any length takes bounded memory beyond its own shingles.
    """
    h = labelled(ids)
    if not len(h):
        return []
    base = (h ^ (h >> np.uint64(31))).astype(np.uint32)
    step, every = max(L, BLOCK // SKETCHES), np.arange(SKETCHES)
    places, values = [], []
    for at in range(0, len(h), step):
        v = base[at : at + step] * _MIX[0] + _MIX[1]
        v ^= v >> np.uint32(15)
        for _ in range(min(L, v.shape[1])):  # the least, then the least of the others
            low = v.argmin(axis=1)
            places.append(low + at)
            values.append(v[every, low].astype(np.int64))
            v[every, low] = 0xFFFFFFFF
    place, value = np.stack(places, axis=1), np.stack(values, axis=1)
    if place.shape[1] > L:
        place = np.take_along_axis(place, np.argsort(value, axis=1, kind="stable")[:, :L], axis=1)
    kept = h[np.sort(place, axis=1)]
    s = np.arange(1, SKETCHES + 1, dtype=np.uint64)
    for i in range(kept.shape[1]):
        s = (s ^ (s >> np.uint64(27))) * np.uint64(0x94D049BB133111EB) + kept[:, i]
    return s.view(np.int64).tolist()


def signature(ids: np.ndarray) -> bytes:
    """How many words, then how many pairs of adjoining words, fall in each bin; 255 at most,
    which keeps the bounds below valid."""
    runs = (ids[:-1] ^ (ids[:-1] >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + ids[1:]
    runs = (runs * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(32)
    counts = [np.bincount((x % np.uint64(BINS)).astype(np.int64), minlength=BINS) for x in (ids, runs)]
    return np.minimum(np.concatenate(counts), 255).astype(np.uint8).tobytes()


def short_ids(ids: np.ndarray) -> bytes:
    """16 bits of each word's id in order of size.  Words that share them look alike, which
    keeps the bound below valid; they are far fewer than those that share a bin."""
    return np.sort((ids >> np.uint64(48)).astype(np.uint16)).tobytes()


class _Bags:
    """Sorted numbers below ``most`` of many texts, to count how many any of them has in common with one."""

    def __init__(self, texts: list[np.ndarray], most: int):
        self.ends = np.cumsum([0, *map(len, texts)])
        self.of = np.concatenate([np.zeros(0, np.uint16), *texts])
        new = np.append(True, self.of[1:] != self.of[:-1])[: len(self.of)]
        new[self.ends[:-1][self.ends[:-1] < len(new)]] = True
        every = np.arange(len(self.of))
        self.nth = (every - np.maximum.accumulate(np.where(new, every, 0))).astype(np.int32)
        self.room = np.zeros(most, np.int32)

    def common(self, text: np.ndarray, at: np.ndarray) -> np.ndarray:
        """For each of the texts ``at``: the n-th of equal ids counts if ``text`` has n of it."""
        values, counts = np.unique(text, return_counts=True)
        self.room[values] = counts
        sizes = self.ends[at + 1] - self.ends[at]
        ends = np.cumsum(sizes)
        there = np.arange(ends[-1] if len(ends) else 0) + np.repeat(self.ends[at] - (ends - sizes), sizes)
        sums = np.append(0, np.cumsum(self.nth[there] < self.room[self.of[there]]))
        self.room[values] = 0
        return sums[ends] - sums[ends - sizes]


def near_pairs(asked: tuple, others: tuple) -> tuple[list[int], list[int]]:
    """Pairs of an asked member and another whose lengths, word counts and words allow the band.

    Both sides are (ids, groups, sizes, counts, short ids, earlier buckets), the others also
    which of them are asked somewhere; of a pair that is asked both ways, only the way from the
    lesser id counts, and a pair that an earlier bucket has too is left to that bucket."""
    ids, groups, sizes, signs, words, earlier, twice = others
    bags, met = _Bags(words, 1 << 16), _Bags(earlier, 1 + max((int(x[-1]) for x in earlier if len(x)), default=0))
    count = lambda x: x.reshape(-1, 2, BINS).sum(axis=2, dtype=np.int64)
    total = count(signs)
    limit = lambda x, y: np.floor(np.maximum(x, y) * (1 - SIMILARITY) + 1e-9)
    a, b = [], []
    for i, group, size, sign, own, before in zip(*asked):
        fits = (groups != group) & (np.abs(sizes - size) <= limit(sizes, size)) & (~twice | (ids > i))
        at = np.flatnonzero(fits)
        at = at[met.common(before[before < len(met.room)], at) == 0]
        lost = np.maximum(count(sign), total[at]) - count(np.minimum(signs[at], sign))
        most, near = limit(sizes[at], size), []
        at = at[(lost[:, 0] <= most) & (lost[:, 1] <= 2 * most)]  # an edit breaks two pairs at most
        for part in np.split(at, range(FEW, len(at), FEW)):
            lost = np.maximum(len(own), bags.ends[part + 1] - bags.ends[part]) - bags.common(own, part)
            near.append(part[lost <= limit(sizes[part], size)])
        at = np.concatenate(near)
        a += [int(min(i, x)) for x in ids[at]]
        b += [int(max(i, x)) for x in ids[at]]
    return a, b


def edit_distance(a: np.ndarray, b: np.ndarray, limit: int) -> int | None:
    """Edit distance in words if at most ``limit``; furthest places per diagonal of the band,
    all diagonals at once."""
    n, m = len(a), len(b)
    if abs(n - m) > limit:
        return None
    pa_, pb = np.append(a, a.dtype.type(0)), np.append(b, b.dtype.type(0))  # padding, never compared
    diag = np.arange(-limit, limit + 1)
    far = np.full(2 * limit + 3, -(1 << 40), dtype=np.int64)  # rows reached, padded by one

    def slide(rows: np.ndarray, ks: np.ndarray) -> np.ndarray:
        live = np.flatnonzero((rows >= 0) & (rows + ks >= 0))
        step = 64
        while len(live):
            if len(live) == 1:  # one diagonal: compare long stretches at once
                i = live[0]
                r, c = int(rows[i]), int(rows[i] + ks[i])
                stretch = min(n - r, m - c, step)
                if stretch <= 0:
                    break
                bad = np.flatnonzero(a[r : r + stretch] != b[c : c + stretch])
                rows[i] += bad[0] if len(bad) else stretch
                step *= 4
                if len(bad):
                    break
                continue
            r = rows[live]
            c = r + ks[live]
            same = (r < n) & (c < m) & (pa_[np.minimum(r, n)] == pb[np.minimum(c, m)])
            live = live[same]
            rows[live] += 1
        return rows

    for d in range(limit + 1):
        lo, hi = limit - d, limit + d
        ks = diag[lo : hi + 1]
        mid = far[lo + 1 : hi + 2] + 1
        if d == 0:
            rows = np.array([0])
        else:
            rows = np.maximum(np.maximum(mid, far[lo : hi + 1]), far[lo + 2 : hi + 3] + 1)
        rows = np.minimum(np.minimum(rows, n), m - ks)
        far[lo + 1 : hi + 2] = slide(rows, ks)
        if lo <= limit + m - n <= hi and far[limit + m - n + 1] >= n:
            return d
    return None


def numbered(a: str, b: str) -> tuple[np.ndarray, np.ndarray]:
    """The words of two texts as numbers: equal numbers are equal words, nothing is hashed."""
    names: dict[bytes, int] = {}
    return tuple(np.fromiter((names.setdefault(w, len(names)) for w in words), np.int64, len(words)) for words in (a.encode().split(), b.encode().split()))


def alike(a: np.ndarray, b: np.ndarray, similarity: float = SIMILARITY) -> bool:
    """Whether the texts' edit distance in words is within the band.

    The words one text has more often than the other bound it from below, and so do runs of
    two to four words: an edit breaks at most q runs of q words, so texts within the band have
    all but ``q * limit`` of the longer one's runs in common.  Long texts of the same
    vocabulary fail here, before an alignment that takes the square of the band.
    """
    limit = int((1 - similarity) * max(len(a), len(b)) + 1e-9)
    if abs(len(a) - len(b)) > limit:
        return False
    if not len(a) or not len(b):
        return len(a) == len(b)
    names, dense = np.unique(np.concatenate([a, b]), return_inverse=True)
    more = np.bincount(dense[: len(a)], minlength=len(names)) - np.bincount(dense[len(a) :], minlength=len(names))
    if max(more[more > 0].sum(), -more[more < 0].sum()) > limit:
        return False
    runs = [dense[: len(a)], dense[len(a) :]]
    for q in range(2, 5):
        if min(len(a), len(b)) < q or max(len(a), len(b)) - q + 1 <= q * limit:
            break
        longer = [r[:-1] * np.int64(len(names)) + dense[at + q - 1 : at + q - 1 + len(r) - 1] for r, at in zip(runs, (0, len(a)))]
        codes, both = np.unique(np.concatenate(longer), return_inverse=True)
        runs = [both[: len(longer[0])], both[len(longer[0]) :]]
        common = np.minimum(*(np.bincount(r, minlength=len(codes)) for r in runs)).sum()
        if common < max(len(a), len(b)) - q + 1 - q * limit:
            return False
    return edit_distance(a, b, limit) is not None


def slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """The batches in small pieces, so that few texts are Python objects at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def classes(docs: DataFrame, row: str, text: str = "text", space: Scratch | None = None) -> DataFrame:
    """(row, class): class is the smallest row of its class."""
    space = space or Scratch(docs.sparkSession)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import hashlib

        for batch in slices(batches):
            words = [(t or "").encode().split() for t in batch.column(text).to_pylist()]
            ids = [_ids(w) for w in words]
            found = pa.array([sketches(x) for x in ids], pa.list_(pa.int64()))
            sums = pa.array([hashlib.sha1(b" ".join(w)).digest() for w in words], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(row), sums, pa.array([len(w) for w in words], pa.int32()), found], ["row", "sum", "size", "sketch"])

    coded = space.write(docs.select(row, text).mapInArrow(read, "row long, sum binary, size int, sketch array<long>"), "omh-sketches")
    firsts = space.write(coded.groupBy("sum").agg(F.min("row").alias("first")), "omh-firsts")
    mine = firsts.select(F.col("first").alias("row"), F.col("sum").alias("own"))
    one = coded.join(mine, "row").where("sum = own").select(F.col("row").alias("first"), "size", F.explode("sketch").alias("key"))
    # One shuffle of the sketches' rows; a sum by bucket and a join would take two.
    bucket = Window.partitionBy("key")
    lead = {"n": F.count(F.lit(1)).over(bucket), "other": F.min("first").over(bucket), "other_size": F.min_by("size", "first").over(bucket)}
    shared = space.write(one.withColumns(lead).where("n > 1").drop("n"), "omh-buckets")
    sums = space.write(coded.select("row", "sum"), "omh-sums")
    space.drop(coded)
    named = docs.select(F.col(row).alias("first"), F.coalesce(text, F.lit("")).alias("x"))
    texts = space.write(named.join(shared.select("first").distinct(), "first", "left_semi"), "omh-texts")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            good = [alike(*numbered(x, y)) for x, y in zip(batch.column("x").to_pylist(), batch.column("y").to_pylist())]
            yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    def aligned(pairs: DataFrame) -> DataFrame:
        """The pairs (first, other) that are alike.  A hot ``other`` has many cells, each of
        which gets its text once."""
        cells = pairs.groupBy("other").agg(F.ceil(F.count(F.lit(1)) / CELL).alias("cells"))
        pairs = pairs.join(cells, "other").select("first", "other", F.pmod(F.xxhash64("first"), F.col("cells")).alias("cell"))
        others = pairs.select("other", "cell").distinct().join(texts.select(F.col("first").alias("other"), F.col("x").alias("y")), "other")
        both = pairs.join(texts, "first").join(others, ["other", "cell"])
        return space.write(both.select(F.col("first").alias("a"), F.col("other").alias("b"), "x", "y").mapInArrow(verify, "a long, b long"), "omh-links")

    near = F.abs(F.col("size") - F.col("other_size")) <= F.floor(F.greatest("size", "other_size") * (1 - SIMILARITY) + 1e-9)

    def grouped(rows: DataFrame, found: DataFrame, name: str) -> DataFrame:
        """The rows with the class of ``name``: its component, or itself."""
        of = found.select(F.col("id").alias(name), F.col("component").alias(f"{name}_class"))
        return rows.join(of, name, "left").withColumn(f"{name}_class", F.coalesce(f"{name}_class", name))

    met = shared.where("first <> other").where(near).select("first", "other").distinct()
    to_leads = space.write(met, "omh-leads")
    best = space.write(to_leads.groupBy("first").agg(F.min("other").alias("other")), "omh-best")
    links = aligned(best)
    # Each text has one link at most by now, to a lesser one; two steps along it name most classes.
    step = links.select(F.col("b").alias("over"), F.col("b").alias("id"), F.col("a").alias("from"))
    ahead = links.select(F.col("a").alias("over"), F.col("b").alias("to"))
    step = step.join(ahead, "over", "left").select(F.col("from").alias("id"), F.coalesce("to", "id").alias("component"))
    rest = grouped(grouped(to_leads.join(best, ["first", "other"], "left_anti"), step, "first"), step, "other").where("first_class <> other_class")
    rest = space.write(rest.select("first", "other"), "omh-rest")
    more = aligned(rest)
    found = components(more.unionByName(links), space)
    space.drop(links, more, best, rest)

    live = grouped(shared.select("key", "first", "size"), found, "first")
    alike_ = Window.partitionBy("key", "first_class")
    live = live.repartition("key").withColumns({"same": F.count(F.lit(1)).over(alike_), "words": F.sum("size").over(alike_)})
    live = live.withColumns({"n": F.count(F.lit(1)).over(bucket), "all": F.sum("size").over(bucket), "largest": F.max(F.struct("same", "first_class", "words")).over(bucket)}).where("n > largest.same")
    blocks = lambda n, m: F.greatest(F.ceil(n / MEMBERS), F.ceil(m / WORDS)).cast("int")
    rounds = blocks(F.col("n") - F.col("largest.same"), F.col("all") - F.col("largest.words")).alias("rounds")
    live = live.select("key", "first", "first_class", F.col("largest.first_class").alias("main"), blocks(F.col("n"), F.col("all")).alias("blocks"), rounds)
    placed = space.write(live, "omh-live")
    space.drop(shared)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            ids = [word_ids(t) for t in batch.column("x").to_pylist()]
            counts, short = (pa.array([f(x) for x in ids], pa.binary()) for f in (signature, short_ids))
            yield pa.RecordBatch.from_arrays([batch.column("first"), pa.array([len(x) for x in ids], pa.int32()), counts, short], ["first", "size", "counts", "words"])

    # Only texts of buckets of several classes are counted; each meets its counts once, not once
    # in each of its buckets, and equal rows of one id count once.
    of = texts.join(placed.select("first").distinct(), "first", "left_semi").distinct()
    of = space.write(of.mapInArrow(sign, "first long, size int, counts binary, words binary"), "omh-counts")
    places = F.collect_set(F.struct("key", "main", "blocks", "rounds")).alias("places")
    live = placed.groupBy("first", "first_class").agg(places).join(of, "first")
    live = live.withColumn("keys", F.col("places.key"))
    live = live.select("first", "first_class", "size", "counts", "words", "keys", F.inline("places")).withColumn("minor", F.col("first_class") != F.col("main"))
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    own = lambda n: F.pmod(F.xxhash64("first"), F.col(n)).cast("int")
    one_, columns = F.lit(True), ["first", "first_class", "size", "counts", "words", "keys", "minor"]
    dealt = live.select("key", own("blocks").alias("block"), every("rounds").alias("round"), *columns, (~one_).alias("asked"))
    dealt = dealt.unionByName(live.where("minor").select("key", every("blocks").alias("block"), own("rounds").alias("round"), *columns, one_.alias("asked")))

    def compare(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        lists = group.column("keys").combine_chunks()
        flat, ends = lists.flatten().to_numpy(), np.cumsum(pc.list_value_length(lists).to_numpy())
        numbers = np.unique(flat, return_inverse=True)[1]
        small = flat < group.column("key")[0].as_py()
        earlier = [np.sort(n[s]) for n, s in zip(np.split(numbers, ends[:-1]), np.split(small, ends[:-1]))]
        asks = np.asarray(group.column("asked").to_pylist(), bool)

        def side(asked: bool) -> list:
            part = group.filter(pc.equal(group.column("asked"), asked)).combine_chunks()
            signs = np.frombuffer(b"".join(part.column("counts").to_pylist()), np.uint8).reshape(part.num_rows, 2 * BINS)
            short = [np.frombuffer(w, np.uint16) for w in part.column("words").to_pylist()]
            before = [earlier[i] for i in np.flatnonzero(asks == asked)]
            return [*(part.column(c).to_numpy() for c in ("first", "first_class", "size")), signs, short, before, np.asarray(part.column("minor").to_pylist(), bool)]

        a_, b_ = near_pairs(tuple(side(True)[:6]), tuple(side(False)))
        return pa.table({"other": pa.array(a_, pa.int64()), "first": pa.array(b_, pa.int64())})

    left = dealt.groupBy("key", "block", "round").applyInArrow(compare, "other long, first long")
    left = left.distinct().join(to_leads, ["first", "other"], "left_anti")
    left = space.write(grouped(grouped(left.select("first", "other"), found, "first"), found, "other"), "omh-rest")
    space.drop(to_leads, placed, of)
    reps = grouped(firsts, found, "first").select("sum", F.col("first_class").alias("class"))
    if left.take(1):
        # One pair of any two classes first; the other pairs only where it leaves them apart.
        either = [F.least("first_class", "other_class").alias("low"), F.greatest("first_class", "other_class").alias("high")]
        heads = space.write(left.groupBy(*either).agg(F.min(F.struct("first", "other")).alias("pair")).select("pair.*"), "omh-heads")
        tried = aligned(heads)
        between = lambda rows: rows.select(F.col("a").alias("first"), F.col("b").alias("other")).join(left, ["first", "other"]).select(F.col("first_class").alias("a"), F.col("other_class").alias("b"))
        wider = components(between(tried), space)
        rest = grouped(grouped(left.join(heads, ["first", "other"], "left_anti"), wider, "first_class"), wider, "other_class")
        rest = space.write(rest.where("first_class_class <> other_class_class").select("first", "other"), "omh-rest")
        if rest.take(1):
            last = aligned(rest)
            wider = components(between(tried.unionByName(last)), space)
            space.drop(last)
        reps = grouped(reps, wider, "class").select("sum", F.col("class_class").alias("class"))
        space.drop(heads, tried, rest)
    space.drop(left, texts)
    return sums.select("row", "sum").join(reps, "sum").select(F.col("row").alias(row), "class")


def near_copies(docs: DataFrame, space: Scratch | None = None) -> DataFrame:
    """doc_id, class_id (smallest doc_id of the class), kept."""
    out = classes(docs.select("doc_id", "text"), "doc_id", space=space)
    return out.select("doc_id", F.col("class").alias("class_id"), (F.col("doc_id").eqNullSafe(F.col("class"))).alias("kept"))


def keep_one(docs: DataFrame, space: Scratch | None = None) -> DataFrame:
    """One document of each class, with the columns it came with.

    Rows of one doc_id are one document, of which one row stays; rows without a doc_id all
    stay.  Texts are shuffled once and not written.
    """
    named = docs.where("doc_id is not null")
    out = classes(named.select("doc_id", "text"), "doc_id", space=space).where(F.col("doc_id") == F.col("class")).select("doc_id").distinct()
    return named.join(out, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(*docs.columns).unionByName(docs.where("doc_id is null"))
