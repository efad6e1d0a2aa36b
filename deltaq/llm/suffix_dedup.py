"""Repeated passages by suffix arrays of shards, sorted by induction.

Every window of ``WIDTH`` bytes has a minimiser, the least hash of its ``GRAM``-byte grams;
equal windows have equal minimisers.  The work goes from cheap to dear:

0. of equal texts only the smallest document's is looked through: all windows of the others
   are removed, since it has them too.
1. documents are dealt over chunks by content; a chunk's distinct minimisers travel as
   sorted runs of ``KEY_BYTES`` bytes each to buckets of the hash range, where those of two
   or more documents (or chunks) are found and named to their chunks.  A minimiser that
   every document has is one number a chunk.
2. consecutive windows of such a minimiser are one piece.  A piece travels as its place and
   128-bit digest; equal pieces are summed up to one row with the smallest document, before
   the shuffle.
3. a minimiser with one piece needs no sorting.  Of the others, each different piece gives
   up its bytes once, from one of its places; they are dealt over shards of about
   ``SHARD_BYTES``; a shard's suffixes are sorted by induction, common prefixes come from
   the permuted array, and each run of suffixes that share ``WIDTH`` bytes gets its smallest
   document.  A minimiser with more bytes of pieces than ``HOT_BYTES`` is dealt by whole
   windows instead, one group for each.
4. a window is removed where its smallest document is smaller than its own; the spans go
   back to the chunks.

Defined results: null text is empty; texts shorter than a window lose nothing; rows of one
doc_id never remove each other; a row without doc_id removes nothing and loses nothing;
equal rows give equal results; an empty table gives no rows; extra columns are kept out.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch

WIDTH, GRAM = 50, 24
#: Leading bytes of a minimiser that are compared over chunks; others are equal by chance at
#: most, and only pieces of equal digests or bytes count later.
KEY_BYTES = 6
#: Bytes of text in a chunk, of minimisers in a bucket, of pieces in a shard.
CHUNK_BYTES, BUCKET_BYTES, SHARD_BYTES = 4 << 20, 4 << 20, 2 << 20
#: A minimiser with more bytes of different pieces is dealt by whole windows.
HOT_BYTES = 1 << 20
#: Bytes hashed at once.
BLOCK = 1 << 17
#: Symbols a bucket must have on average for whole buckets to be induced at once.
DENSE = 24
#: Ends a piece; no byte of UTF-8.
END = b"\xff"


# -- suffix arrays ---------------------------------------------------------------------


def suffix_array(s, alphabet: int) -> list[int]:
    """Induced sorting; the last symbol is the only, smallest one (0)."""
    return induced(np.asarray(s, np.int64), alphabet).tolist()


def induced(s: np.ndarray, alphabet: int) -> np.ndarray:
    """The suffix array: suffixes are classified, leftmost-smaller substrings are sorted and
    named, a text of names is sorted in turn where names repeat, and its order induces the
    whole array.  Buckets are induced as a whole where they hold many suffixes each,
    symbol by symbol otherwise."""
    n = len(s)
    if n <= 2:
        return np.arange(n - 1, -1, -1)
    small = _smaller(s)
    lms = np.flatnonzero(small[1:] & ~small[:-1]) + 1
    induce = _induce_buckets if n > DENSE * min(alphabet, n) else _induce_symbols
    first = induce(s, small, lms, alphabet)
    is_lms = np.zeros(n, bool)
    is_lms[lms] = True
    by_order = first[is_lms[first]]
    new = _differ(s, lms, by_order)
    name = np.empty(n, np.int64)
    name[by_order] = np.cumsum(new) - 1
    names = int(new.sum())
    if names == len(lms):
        order = by_order
    else:
        order = lms[induced(name[lms], names)]
    return induce(s, small, order, alphabet)


def _smaller(s: np.ndarray) -> np.ndarray:
    """Whether each suffix is smaller than the one after it; the last one counts as smaller."""
    n = len(s)
    step = np.sign(s[1:] - s[:-1])
    at = np.where(step != 0, np.arange(n - 1), n - 1)
    at = np.minimum.accumulate(at[::-1])[::-1]
    return np.append(np.append(step, -1)[at] > 0, True)


def _differ(s: np.ndarray, lms: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Of leftmost-smaller substrings in order, whether each differs from the one before."""
    n = len(s)
    size = np.zeros(n, np.int64)
    size[lms] = np.diff(np.append(lms, n - 1)) + 1
    a, b = order[1:], order[:-1]
    new = size[a] != size[b]
    left = np.flatnonzero(~new)
    for i in range(64):
        left = left[i < size[a[left]]]
        if not len(left):
            break
        bad = s[a[left] + i] != s[b[left] + i]
        new[left[bad]] = True
        left = left[~bad]
    for k in left.tolist():  # the few long ones
        x, y, m = int(a[k]), int(b[k]), int(size[a[k]])
        new[k] = not np.array_equal(s[x : x + m], s[y : y + m])
    return np.append(True, new)


def _borders(s: np.ndarray, alphabet: int) -> tuple[np.ndarray, np.ndarray]:
    counts = np.bincount(s, minlength=alphabet)
    tails = np.cumsum(counts)
    return tails - counts, tails


def _induce_buckets(s: np.ndarray, small: np.ndarray, lms: np.ndarray, alphabet: int) -> np.ndarray:
    """All suffixes from the leftmost-smaller ones: larger ones bucket by bucket upwards,
    then smaller ones downwards.  What a bucket adds to itself is its next wave."""
    heads, tails = _borders(s, alphabet)
    sa = np.full(len(s), -1, np.int64)
    seeds = lms[np.argsort(s[lms], kind="stable")]
    n_seeds = np.bincount(s[lms], minlength=alphabet)
    ends = np.cumsum(n_seeds)
    used = np.flatnonzero(tails > heads)

    def before(batch: np.ndarray, wanted: bool) -> np.ndarray:
        j = batch[batch > 0] - 1
        return j[small[j] == wanted]

    def deal(j: np.ndarray, at: np.ndarray, down: bool) -> None:
        c = s[j]
        order = np.argsort(c, kind="stable")
        j, c = j[order], c[order]
        start = np.flatnonzero(np.append(True, c[1:] != c[:-1]))
        n = np.diff(np.append(start, len(c)))
        rank = np.arange(len(c)) - np.repeat(start, n)
        sa[at[c] - 1 - rank if down else at[c] + rank] = j
        at[c[start]] += -n if down else n

    at = heads.copy()
    for c in used.tolist():
        low = heads[c]
        while low < at[c]:
            high = at[c]
            j = before(sa[low:high], False)
            if len(j):
                deal(j, at, False)
            low = high
        if n_seeds[c]:
            j = before(seeds[ends[c] - n_seeds[c] : ends[c]], False)
            if len(j):
                deal(j, at, False)
    tops, at = at, tails.copy()
    at[s[-1]] -= 1
    sa[0] = len(s) - 1
    for c in used[::-1].tolist():
        high = tails[c]
        while at[c] < high:
            low = at[c]
            j = before(sa[low:high][::-1], True)
            if len(j):
                deal(j, at, True)
            high = low
        j = before(sa[heads[c] : tops[c]][::-1], True)
        if len(j):
            deal(j, at, True)
    return sa


def _induce_symbols(s: np.ndarray, small: np.ndarray, lms: np.ndarray, alphabet: int) -> np.ndarray:
    """The same, one symbol at a time, for texts of many different symbols."""
    heads, tails = _borders(s, alphabet)
    n, text = len(s), s.tolist()
    before = np.append(-1, s[:-1])
    lesser = np.append(False, small[:-1])
    # of each suffix, the symbol before it if that one is larger (smaller); else, and of an
    # empty place (-1), none
    larger_one = np.append(np.where(lesser, -1, before), -1).tolist()
    smaller_one = np.append(np.where(lesser, before, -1), -1).tolist()
    sa, at = [-1] * n, tails.tolist()
    for i in reversed(lms.tolist()):
        c = text[i]
        at[c] -= 1
        sa[at[c]] = i
    at = heads.tolist()
    for i in sa:  # places that are filled on the way are met further on
        c = larger_one[i]
        if c >= 0:
            k = at[c]
            sa[k] = i - 1
            at[c] = k + 1
    at = tails.tolist()
    for i in reversed(sa):
        c = smaller_one[i]
        if c >= 0:
            k = at[c] - 1
            sa[k] = i - 1
            at[c] = k
    return np.array(sa, np.int64)


def common_prefixes(text: np.ndarray, sa: np.ndarray, most: int = WIDTH) -> np.ndarray:
    """Common prefix of the k-th suffix and the one before it, up to ``most`` bytes.

    Computed in the order of the text (permuted), eight bytes at a time, then put in the
    order of the array.
    """
    n = len(text)
    padded = np.concatenate([text, np.zeros(most + 16, np.uint8)])
    word = np.ndarray((n + most + 8,), "<u8", padded.data, strides=(1,))
    before = np.empty(n, np.int64)
    before[sa[1:]] = sa[:-1]
    before[sa[0]] = -1
    live = np.flatnonzero(before >= 0)
    other = before[live]
    permuted = np.zeros(n, np.int64)
    for at in range(0, most, 8):
        odd = word[live + at] ^ word[other + at]
        bits = odd & (~odd + np.uint64(1))
        same = np.where(odd == 0, 8, np.frexp(bits.astype(np.float64))[1].astype(np.int64) - 1 >> 3)
        permuted[live] += same
        go = odd == 0
        live, other = live[go], other[go]
    permuted = np.minimum(permuted, np.minimum(n - np.arange(n), most))
    permuted[before >= 0] = np.minimum(permuted, n - before)[before >= 0]
    return permuted[sa]


def owners(pieces: list[bytes], docs: list[int], width: int = WIDTH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every window of every piece, the smallest document with an equal window, as runs:
    (piece, first window, document)."""
    text = np.frombuffer(END.join(pieces) + END + b"\0", np.uint8)
    size = np.array([len(p) for p in pieces])
    starts = np.cumsum(size + 1) - size - 1
    piece = np.repeat(np.arange(len(pieces)), size + 1)
    place = np.arange(len(text) - 1) - starts[piece]
    symbols = text.astype(np.int64) + 1
    symbols[-1] = 0
    sa = induced(symbols, 257)
    run = np.cumsum(common_prefixes(text, sa, width) < width) - 1
    real = np.append(place <= size[piece] - width, False)
    piece, place = np.append(piece, 0), np.append(place, 0)
    least = np.full(int(run[-1]) + 1, np.iinfo(np.int64).max)
    there = real[sa]
    np.minimum.at(least, run[there], np.asarray(docs, np.int64)[piece[sa[there]]])
    owner = np.empty(len(text), np.int64)
    owner[sa] = least[run]
    piece, place, owner = piece[real], place[real], owner[real]
    if not len(piece):
        return piece, place, owner
    new = np.append(True, (piece[1:] != piece[:-1]) | (owner[1:] != owner[:-1]))
    return piece[new], place[new], owner[new]


# -- minimisers ------------------------------------------------------------------------


def minimisers(data: bytes) -> np.ndarray:
    """Of every window, the least gram hash."""
    n = len(data) - GRAM + 1
    if n < WIDTH - GRAM + 1:
        return np.zeros(0, np.uint64)
    padded = np.frombuffer(data, np.uint8)
    word = np.ndarray((len(data) - 7,), "<u8", padded.data, strides=(1,))
    h = word[:n] * np.uint64(0x9E3779B97F4A7C15)
    for at in range(8, GRAM, 8):
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xD6E8FEB86659FD93)
        h ^= word[at : at + n] + np.uint64(0x632BE59BD9B4E019)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    span, low, have = WIDTH - GRAM + 1, h, 1
    while have < span:
        step = min(have, span - have)
        low = np.minimum(low[: len(low) - step], low[step:])
        have += step
    return low


def runs(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, minimiser, first window, end window) of every run of windows of one minimiser
    in one text.  Texts are joined up to ``BLOCK`` bytes, longer ones cut with an overlap."""
    out: list[tuple] = []
    size = np.array([len(t) for t in texts], np.int64)
    block: list[int] = []
    filled = 0

    def add(data: bytes, of: np.ndarray, sizes: np.ndarray, shift: int = 0) -> None:
        m = minimisers(data)
        n, starts = len(m), np.cumsum(sizes) - sizes
        new = np.empty(n, bool)
        new[0] = True
        np.not_equal(m[1:], m[:-1], out=new[1:])
        for border in (starts, starts + sizes - (WIDTH - 1)):  # windows across texts are runs of their own
            new[border[border < n]] = True
        start = np.flatnonzero(new)
        length = np.diff(np.append(start, n))
        text = np.searchsorted(starts, start, side="right") - 1
        at = start - starts[text]
        keep = at <= sizes[text] - WIDTH
        at = at[keep] + shift
        out.append((of[text[keep]], m[start[keep]], at, at + length[keep]))

    def flush() -> None:
        nonlocal block, filled
        if block:
            add(b"".join(texts[i] for i in block), np.array(block), size[block])
        block, filled = [], 0

    for i, t in enumerate(texts):
        if size[i] < WIDTH:
            continue
        if size[i] > BLOCK:
            for a in range(0, len(t) - WIDTH + 1, BLOCK):
                part = t[a : a + BLOCK + WIDTH - 1]
                add(part, np.array([i]), np.array([len(part)]), a)
            continue
        if filled + size[i] > BLOCK:
            flush()
        block.append(i)
        filled += size[i]
    flush()
    if not out:
        z = np.zeros(0, np.int64)
        return z, z.astype(np.uint64), z, z
    return tuple(np.concatenate(c) for c in zip(*out))


def _rows(group: pa.Table, firsts: pa.Table) -> tuple[list[int], list[bytes]]:
    """The documents of a chunk that are the first of their text, in one order at every
    reading: by id, then text."""
    known = {(d, s) for d, s in zip(firsts.column("doc").to_pylist(), firsts.column("sum").to_pylist()) if s is not None}
    both = {(d, (t or "").encode()) for d, t, s in zip(*(group.column(c).to_pylist() for c in ("doc", "text", "sum"))) if (d, s) in known}
    return [d for d, _ in sorted(both)], [t for _, t in sorted(both)]


def _heads(minimiser: np.ndarray) -> np.ndarray:
    """The leading bytes that are compared over chunks, as numbers."""
    return minimiser >> np.uint64(64 - 8 * KEY_BYTES)


def _blob(keys: np.ndarray) -> bytes:
    return keys.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :KEY_BYTES].tobytes()


def _keys(blob: bytes) -> np.ndarray:
    out = np.zeros((len(blob) // KEY_BYTES, 8), np.uint8)
    out[:, :KEY_BYTES] = np.frombuffer(blob, np.uint8).reshape(-1, KEY_BYTES)
    return out.view("<u8").reshape(-1)


def removed(docs: DataFrame, space: Scratch) -> tuple[DataFrame, DataFrame]:
    """The documents by chunk (chunk, doc, text, sum), and by chunk which of them are the first
    of their text (doc, sum) and the removed windows' spans (place of the document among
    the chunk's first ones, a, b)."""
    total = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    chunks, buckets = max(1, -(-total // CHUNK_BYTES)), max(1, total // 2 // BUCKET_BYTES)
    chunk = F.pmod(F.xxhash64("doc", "sum"), F.lit(chunks)).alias("chunk")
    named_docs = docs.select(F.col("doc_id").alias("doc"), "text", F.unhex(F.md5(F.coalesce("text", F.lit("")))).alias("sum"))
    chunked = named_docs.select(chunk, "doc", "text", "sum")
    least = named_docs.where("doc is not null").groupBy("sum").agg(F.min("doc").alias("doc"))
    firsts = space.write(least.select(chunk, "doc", "sum"), "suffix-firsts")
    nothing = {"chunk": "long", "doc": "long", "sum": "binary", "keys": "binary", "place": "long", "a": "long", "b": "long", "key": "long", "p": "long", "q": "long", "nr": "long", "low": "long"}
    side = lambda df: df.select(*[F.col(c) if c in df.columns else F.lit(None).cast(t).alias(c) for c, t in nothing.items()])

    def send(key: tuple, group: pa.Table, given: pa.Table) -> pa.Table:
        """A chunk's minimisers by bucket; those of two documents of the chunk come first."""
        of_doc, texts = _rows(group, given)
        of, m, _, _ = runs(texts)
        m = _heads(m)
        order = np.lexsort((np.array(of_doc, np.int64)[of] if len(of) else of, m))
        m, doc = m[order], np.array(of_doc, np.int64)[of[order]] if len(of) else of
        start = np.flatnonzero(np.append(True, m[1:] != m[:-1])) if len(m) else np.zeros(0, np.int64)
        end = np.append(start[1:], len(m)) - 1 if len(m) else start
        keys, twice = m[start], doc[start] != doc[end]
        of_bucket = (keys >> np.uint64(8 * KEY_BYTES - 32)) * np.uint64(buckets) >> np.uint64(32)
        cut = np.searchsorted(of_bucket, np.arange(buckets + 1, dtype=np.uint64))
        some = np.flatnonzero(cut[1:] > cut[:-1])
        parts = [(keys[a:b], twice[a:b]) for a, b in zip(cut[some], cut[some + 1])]
        return pa.table({
            "chunk": pa.array([key[0].as_py()] * len(some), pa.int64()), "bucket": pa.array(some, pa.int64()),
            "once": pa.array([_blob(k[~t]) for k, t in parts], pa.binary()), "twice": pa.array([_blob(k[t]) for k, t in parts], pa.binary()),
        })

    sent = chunked.groupBy("chunk").cogroup(firsts.groupBy("chunk")).applyInArrow(send, "chunk long, bucket long, once binary, twice binary")

    def meet(group: pa.Table) -> pa.Table:
        """The minimisers of several documents, back to each chunk that has them."""
        of = group.column("chunk").to_numpy()
        sides = [[_keys(x) for x in group.column(c).to_pylist()] for c in ("once", "twice")]
        every = np.concatenate([np.concatenate(s) for s in sides])
        keys, count = np.unique(every, return_counts=True)
        common = np.union1d(keys[count > 1], np.concatenate(sides[1]))
        found = [np.concatenate([t, o[np.isin(o, common, assume_unique=True)]]) for o, t in zip(*sides)]
        return pa.table({"chunk": pa.array(of, pa.int64()), "keys": pa.array([_blob(k) for k in found], pa.binary())})

    named = space.write(sent.groupBy("bucket").applyInArrow(meet, "chunk long, keys binary").where("octet_length(keys) > 0"), "suffix-keys")

    def cut(key: tuple, group: pa.Table, wanted: pa.Table) -> pa.Table:
        """The pieces of a chunk's windows whose minimiser is common: where they are (number of
        the run in the chunk) and their digests."""
        of_doc, texts = _rows(group, wanted)
        keys = np.unique(_keys(b"".join(wanted.column("keys").drop_null().to_pylist())))
        of, m, a, b = runs(texts) if len(keys) else runs([])
        nr = np.flatnonzero(np.isin(_heads(m), keys))
        of, m, a, b = of[nr], m[nr].view(np.int64), a[nr], b[nr]
        sums = b"".join(hashlib.md5(texts[i][x:y]).digest() for i, x, y in zip(of.tolist(), a.tolist(), (b + WIDTH - 1).tolist()))
        p, q = np.frombuffer(sums, "<i8").reshape(-1, 2).T
        return pa.table({
            "chunk": pa.array([key[0].as_py() if key[0] is not None else None] * len(of), pa.int64()), "place": pa.array(of, pa.int64()),
            "doc": pa.array(np.array(of_doc, np.int64)[of] if len(of) else of, pa.int64()), "key": pa.array(m, pa.int64()), "start": pa.array(a, pa.int64()),
            "n": pa.array(b - a, pa.int64()), "nr": pa.array(nr, pa.int64()), "p": pa.array(p, pa.int64()), "q": pa.array(q, pa.int64()),
        })

    def give(key: tuple, group: pa.Table, wanted: pa.Table) -> pa.Table:
        """The bytes of the pieces that a chunk is asked for."""
        _, texts = _rows(group, wanted)
        asked = wanted.filter(pc.is_valid(wanted.column("nr")))
        of, _, a, b = runs(texts) if asked.num_rows else runs([])
        nr = asked.column("nr").to_numpy()
        pieces = [texts[i][x:y] for i, x, y in zip(of[nr].tolist(), a[nr].tolist(), (b[nr] + WIDTH - 1).tolist())]
        return asked.select(["key", "p", "q", "low"]).append_column("piece", pa.array(pieces, pa.binary()))

    schema = "chunk long, place long, doc long, key long, start long, n long, nr long, p long, q long"
    pieces = space.write(chunked.groupBy("chunk").cogroup(side(named).unionByName(side(firsts)).groupBy("chunk")).applyInArrow(cut, schema), "suffix-pieces")
    space.drop(named)
    at = (F.shiftleft("chunk", 32) + F.col("nr")).alias("at")
    single = pieces.select("key", "p", "q", "doc", "n", at).groupBy("key", "p", "q").agg(F.min("doc").alias("low"), F.max("doc").alias("high"), F.max("n").alias("n"), F.min("at").alias("at"))
    single = space.write(single, "suffix-single")
    space.drop()
    by_key = single.groupBy("key").agg(F.count(F.lit(1)).alias("k"), F.min("low").alias("least"), F.max("high").alias("most"), F.sum(F.col("n") + (WIDTH - 1)).alias("size"))
    shared = space.write(by_key.where("least < most").select("key", "k", "size"), "suffix-shared")
    alone = single.where("low < high").join(shared.where("k = 1").select("key"), "key", "left_semi")
    alone = space.write(alone.select("p", "q", F.col("low").alias("owner")), "suffix-alone")
    asked = single.join(shared.where("k > 1").select("key"), "key", "left_semi")
    asked = space.write(asked.select(F.shiftright("at", 32).alias("chunk"), F.col("at").bitwiseAND(F.lit((1 << 32) - 1)).alias("nr"), "key", "p", "q", "low"), "suffix-asked")
    many, hot = shared.where((F.col("k") > 1) & (F.col("size") <= HOT_BYTES)), shared.where((F.col("k") > 1) & (F.col("size") > HOT_BYTES))
    shards = max(1, (many.agg(F.sum("size")).first()[0] or 0) // SHARD_BYTES)
    space.drop(single)
    given = chunked.groupBy("chunk").cogroup(side(asked).unionByName(side(firsts)).groupBy("chunk")).applyInArrow(give, "key long, p long, q long, low long, piece binary")
    given = space.write(given.withColumnRenamed("low", "doc"), "suffix-given")
    space.drop(asked)

    def sort_shard(group: pa.Table) -> pa.Table:
        piece, at, owner = owners(group.column("piece").to_pylist(), group.column("doc").to_pylist())
        border = pa.array(np.searchsorted(piece, np.arange(group.num_rows + 1)), pa.int32())
        part = group.select(["p", "q"])
        for name, values in (("at", at), ("owner", owner)):
            part = part.append_column(name, pa.ListArray.from_arrays(border, pa.array(values, pa.int64())))
        return part

    any_hot = bool(hot.take(1))
    to_sort = given.join(hot.select("key"), "key", "left_anti") if any_hot else given
    to_sort = to_sort.select("p", "q", "piece", "doc", F.pmod(F.xxhash64("key"), F.lit(shards)).alias("shard"))
    owned = to_sort.groupBy("shard").applyInArrow(sort_shard, "p long, q long, at array<long>, owner array<long>")
    if any_hot:
        owned = owned.unionByName(_by_window(given.join(hot.select("key"), "key", "left_semi")))
    owned = space.write(owned, "suffix-owners")
    space.drop(given, shared)
    owned = owned.unionByName(alone.select("p", "q", F.array(F.lit(0).cast("long")).alias("at"), F.array("owner").alias("owner")))
    found = pieces.select("chunk", "place", "doc", "start", "n", "p", "q").join(owned, ["p", "q"]).where(F.exists("owner", lambda o: o < F.col("doc")))
    ends = F.concat(F.slice("at", F.lit(2), F.greatest(F.lit(0), F.size("at") - 1)), F.array("n"))
    each = found.select("chunk", "place", "doc", "start", F.explode_outer(F.arrays_zip("at", ends.alias("end"), "owner")).alias("r")).where("r.owner < doc")
    spans = space.write(each.select("chunk", "place", (F.col("start") + F.col("r.at")).alias("a"), (F.col("start") + F.col("r.end") + (WIDTH - 1)).alias("b")), "suffix-spans")
    space.drop(owned, alone, pieces)
    spans = side(spans).unionByName(side(firsts))
    return chunked, spans


def _by_window(pieces: DataFrame) -> DataFrame:
    """(p, q, at, owner) of hot minimisers' pieces, one group for each different window;
    at and owner are arrays with a place for every window of the piece."""
    at = F.explode(F.sequence(F.lit(0).cast("long"), F.octet_length("piece").cast("long") - WIDTH)).alias("at")
    windows = pieces.select("p", "q", "doc", "piece", at).withColumn("w", F.substring("piece", F.col("at").cast("int") + 1, F.lit(WIDTH)))
    windows = windows.select("p", "q", "doc", "at", "w")
    least = windows.groupBy("w").agg(F.min("doc").alias("owner"))
    owned = windows.join(least, "w").groupBy("p", "q").agg(F.array_sort(F.collect_list(F.struct("at", "owner"))).alias("runs"))
    return owned.select("p", "q", F.col("runs.at").alias("at"), F.col("runs.owner").alias("owner"))


def merged(a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
    """Spans [a, b) as maximal runs."""
    order = np.argsort(a, kind="stable")
    a, b = a[order], np.maximum.accumulate(b[order])
    new = np.append(True, a[1:] > b[:-1])
    ends = np.append(b[np.flatnonzero(new)[1:] - 1], b[-1])
    return list(zip(a[new].tolist(), ends.tolist()))


def digests(docs: DataFrame, space: Scratch | None = None) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and the digest of what remains."""
    space = space or Scratch(docs.sparkSession)
    chunked, spans = removed(docs.select("doc_id", "text"), space)

    def each(group: pa.Table, cut: pa.Table) -> pa.Table:
        of_doc, texts = _rows(group, cut)
        cut = cut.filter(pc.is_valid(cut.column("place")))
        place = cut.column("place").to_numpy()
        order = np.argsort(place, kind="stable")
        place, a, b = place[order], cut.column("a").to_numpy()[order], cut.column("b").to_numpy()[order]
        border = np.searchsorted(place, np.arange(len(texts) + 1))
        spans_of = {(d, t): (border[i], border[i + 1]) for i, (d, t) in enumerate(zip(of_doc, texts))}
        out = []
        for d, t in zip(group.column("doc").to_pylist(), group.column("text").to_pylist()):
            data = (t or "").encode()
            if (d, data) in spans_of:
                x, y = spans_of[d, data]
                gone = merged(a[x:y], b[x:y]) if y > x else []
            else:  # the text of a smaller document, or no doc_id
                gone = [(0, len(data))] if d is not None and len(data) >= WIDTH else []
            kept, at = [], 0
            for p, q in gone:
                kept.append(data[at:p])
                at = q
            rest = b"".join([*kept, data[at:]])
            out.append((d, len(data), len(data) - len(rest), len(gone), hashlib.sha256(rest).hexdigest()))
        cols = list(zip(*out)) or [[]] * 5
        return pa.table({c: pa.array(v, pa.string() if c == "kept_sha256" else pa.int64()) for c, v in zip(("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"), cols)})

    return chunked.groupBy("chunk").cogroup(spans.groupBy("chunk")).applyInArrow(each, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
