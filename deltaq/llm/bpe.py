"""Byte-level BPE by overlapping chunks.

A long text is cut into chunks that overlap.  Every chunk is split into pre-tokens from
its own start, in parallel.  The pre-token pattern never looks back, so once two
neighbouring chunks both have a boundary at one place of their overlap, they agree from
there on: that is where they are stitched.  A boundary counts only if the end of the chunk
cannot have changed it.  Where an overlap shows no such place, the text from there on is
split in one go.  Between stitches the pre-tokens are encoded; decoding concatenates the
bytes of the ids.

Short texts are one chunk and are encoded where they are read.  Chunks of long texts are
dealt out over the cluster, and only their ids meet again, by document.

Defined results: null text is the empty text with no ids; repeated rows and documents
with equal or null ids stay apart; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import heapq
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from itertools import accumulate, chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import own_name, stored

CHUNK = 1 << 15
OVERLAP = 1 << 10
#: Ids of pieces that a worker keeps; more are computed again.
CACHE = 1 << 16
#: Bytes that a worker turns into Python objects at a time.
SLICE_BYTES = 1 << 20
VOCABULARY = "byte_bpe_multi_50k.tiktoken"


def vocabulary_path(name: str = VOCABULARY) -> str:
    from deltaq import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pattern() -> str:
    from deltaq import _tokenizer_assets

    return _tokenizer_assets.PATTERN


class Codec:
    """Ranks of byte strings, and the merges that follow from them."""

    def __init__(self, path: str, pattern_: str):
        import regex

        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.bytes_of = {i: b for b, i in self.ranks.items()}
        self.find = regex.compile(pattern_)
        self.cache: dict[str, list[int] | tuple[int, ...]] = {}
        try:  # the merges of one piece, compiled, where the library is at hand
            import tiktoken

            own = tiktoken.Encoding("own", pat_str=pattern_, mergeable_ranks=self.ranks, special_tokens={})
            self.merge_piece, self.encode_run = own._core_bpe.encode_single_piece, own.encode_ordinary
        except ImportError:
            self.merge_piece, self.encode_run = self.merge, None

    def merge(self, piece: bytes) -> tuple[int, ...]:
        """The ids of one pre-token: the adjacent pair of least rank is merged again and
        again, the leftmost of equals first."""
        whole = self.ranks.get(piece)
        if whole is not None:
            return (whole,)
        if len(piece) > 256:
            return self._merge_long(piece)
        parts = [piece[i : i + 1] for i in range(len(piece))]
        ranks = self.ranks
        pairs = [ranks.get(parts[i] + parts[i + 1], 1 << 40) for i in range(len(parts) - 1)]
        while pairs:
            least = min(pairs)
            if least == 1 << 40:
                break
            i = pairs.index(least)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
            del pairs[i]
            if i < len(pairs):
                pairs[i] = ranks.get(parts[i] + parts[i + 1], 1 << 40)
            if i:
                pairs[i - 1] = ranks.get(parts[i - 1] + parts[i], 1 << 40)
        return tuple(ranks[p] for p in parts)

    def _merge_long(self, piece: bytes) -> tuple[int, ...]:
        """The same with a heap and linked parts, for runs of thousands of bytes."""
        ranks, n = self.ranks, len(piece)
        part = [piece[i : i + 1] for i in range(n)]
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        alive = [True] * n
        heap = [(r, i, 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, length = heapq.heappop(heap)
            j = after[i]
            if not alive[i] or j >= n or len(part[i]) + len(part[j]) != length:
                continue
            part[i] += part[j]
            alive[j] = False
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
            for a, b in ((before[i], i), (i, after[i])):
                if a >= 0 and b < n and (r := ranks.get(part[a] + part[b])) is not None:
                    heapq.heappush(heap, (r, a, len(part[a]) + len(part[b])))
        return tuple(ranks[part[i]] for i in range(n) if alive[i])

    def encode_pieces(self, pieces: list[str]) -> np.ndarray:
        cache, merge = self.cache, self.merge_piece
        new = set(pieces).difference(cache)
        if len(cache) + len(new) > CACHE:
            cache.clear()
            new = set(pieces)
        for p in new:
            cache[p] = merge(p.encode())
        return np.fromiter(chain.from_iterable(map(cache.__getitem__, pieces)), dtype="<u4")

    def encode_stretch(self, text: str) -> np.ndarray:
        """The ids of a text of chunk size at most that starts and ends where pre-tokens do."""
        if self.encode_run is None:
            return self.encode_pieces(self.find.findall(text))
        return np.array(self.encode_run(text), dtype="<u4")

    def lengths(self, pieces: list[str]) -> list[int]:
        return [len(self.merge_piece(p.encode())) for p in pieces]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids.tolist()))


@lru_cache(maxsize=2)
def codec(path: str, pattern_: str) -> Codec:
    """One for each worker process: executors may start anew at any time."""
    return Codec(path, pattern_)


# -- chunks and stitches ---------------------------------------------------------------


def chunks_of(text: str, size: int = CHUNK, overlap: int = OVERLAP) -> Iterator[tuple[int, str, bool]]:
    """Start, text and whether it is the last, of the chunks; each reaches ``overlap`` into the next."""
    for start in range(0, max(1, len(text)), size):
        yield start, text[start : start + size + overlap], start + size >= len(text)


def sure_starts(find, text: str) -> list[int]:
    """Starts of the pre-tokens that what follows the text cannot change.  Its last two
    matches may have been cut short (a run of blanks, or a contraction such as 're).
    A start after a blank is left out: what ends with a blank can't be split alone."""
    return [x for x in [m.start() for m in find.finditer(text)][:-2] if x == 0 or not text[x - 1].isspace()]


@dataclass
class Encoded:
    """One chunk's part in its document.

    ``ids`` are those of its pre-tokens from its own start up to the stitch ``end`` with the
    next chunk (-1: none found); ``lead[i]`` is a boundary within the overlap with the chunk
    before, and ``skip[i]`` the number of ids that stand before it.
    """

    start: int
    ids: np.ndarray
    lead: list[int]
    skip: list[int]
    end: int


def encode_chunk(enc: Codec, start: int, text: str, last: bool, size: int = CHUNK, overlap: int = OVERLAP) -> Encoded:
    end = len(text)
    if not last:
        next_chunk = {size + x for x in sure_starts(enc.find, text[size:])}
        end = next((x for x in sure_starts(enc.find, text) if x in next_chunk), -1)
    if end < 0:
        return Encoded(start, np.zeros(0, "<u4"), [0], [0], -1)
    first = [m.start() for m in enc.find.finditer(text[: overlap + 64])]
    first = [x for x in first if x <= min(overlap, end)] or [0]
    skip = list(accumulate(enc.lengths([text[a:b] for a, b in zip(first, first[1:])]), initial=0))
    return Encoded(start, enc.encode_stretch(text[:end]), first, skip, start + end)


def stitch(chunks: list[Encoded]) -> tuple[np.ndarray, int]:
    """Ids of the chunks from the first on, and the place in the text that they reach.
    It ends before the text does where two chunks have no common boundary."""
    parts, at = [], 0
    for c in chunks:
        if at - c.start not in c.lead or c.end < 0:
            break
        parts.append(c.ids[c.skip[c.lead.index(at - c.start)] :])
        at = c.end
    return np.concatenate(parts) if parts else np.zeros(0, "<u4"), at


def encode_text(enc: Codec, text: str, size: int = CHUNK, overlap: int = OVERLAP) -> np.ndarray:
    """The ids of one text, by its chunks; what cannot be stitched is encoded in one go."""
    if len(text) <= size:
        return enc.encode_stretch(text)
    ids, at = stitch([encode_chunk(enc, *c, size, overlap) for c in chunks_of(text, size, overlap)])
    return ids if at == len(text) else np.concatenate([ids, enc.encode_pieces(enc.find.findall(text, at))])


# -- DataFrames ------------------------------------------------------------------------


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about SLICE_BYTES, so that a worker's Python objects stay
    few even where rows are long."""
    for batch in batches:
        rows = max(1, SLICE_BYTES * batch.num_rows // max(1, batch.nbytes))
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def _with_column(batch: pa.RecordBatch, name: str, values: pa.Array) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([*batch.columns, values], [*batch.schema.names, name])


def encode(docs: DataFrame, path: str | None = None, pattern_: str | None = None, text: str = "text", ids: str = "ids", size: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """The rows with a binary column of ids, each a little-endian unsigned 32-bit integer."""
    path, pattern_ = path or vocabulary_path(), pattern_ or pattern()
    schema = T.StructType([*docs.schema.fields, T.StructField(ids, T.BinaryType())])

    def direct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = codec(path, pattern_)
        for batch in _slices(batches):
            out = [encode_text(enc, t or "", size, overlap).tobytes() for t in batch.column(text).to_pylist()]
            yield _with_column(batch, ids, pa.array(out, pa.binary()))

    is_long = F.coalesce(F.length(text) > size, F.lit(False))
    short = docs.where(~is_long).mapInArrow(direct, schema)
    row, found = own_name(docs, "row"), own_name(docs, "found")
    kept = stored(docs.where(is_long).withColumn(row, F.monotonically_increasing_id()), "bpe-long")

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r, t in zip(batch.column(row).to_pylist(), batch.column(text).to_pylist()):
                for start, chunk, last in chunks_of(t, size, overlap):
                    yield pa.RecordBatch.from_pydict({"row": [r], "start": [start], "last": [last], "chunk": [chunk]})

    def encode_each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = codec(path, pattern_)
        for batch in _slices(batches):
            done = [encode_chunk(enc, s, c, z, size, overlap) for s, c, z in zip(*(batch.column(n).to_pylist() for n in ("start", "chunk", "last")))]
            yield pa.RecordBatch.from_arrays(
                [batch.column("row"), batch.column("start"), pa.array([x.ids.tobytes() for x in done], pa.binary()), pa.array([x.lead for x in done], pa.list_(pa.int64())), pa.array([x.skip for x in done], pa.list_(pa.int64())), pa.array([x.end for x in done], pa.int64())],
                ["row", "start", "ids", "lead", "skip", "stop"],
            )

    def stitch_all(group: pa.Table) -> pa.Table:
        group = group.sort_by("start")
        columns = [group.column(n).to_pylist() for n in ("start", "ids", "lead", "skip", "stop")]
        done, at = stitch([Encoded(s, np.frombuffer(b, "<u4"), lead, skip, end) for s, b, lead, skip, end in zip(*columns)])
        return pa.table({"row": group.column("row")[:1], "ids": pa.array([done.tobytes()], pa.binary()), "at": pa.array([at], pa.int64())})

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = codec(path, pattern_)
        for batch in _slices(batches):
            out = []
            for t, b, at in zip(*(batch.column(n).to_pylist() for n in (text, ids, found))):
                out.append(b if at == len(t) else b + enc.encode_pieces(enc.find.findall(t, at)).tobytes())
            rest = batch.select([n for n in batch.schema.names if n not in (ids, found)])
            yield _with_column(rest, ids, pa.array(out, pa.binary()))

    pieces = kept.select(row, text).mapInArrow(split, "row long, start long, last boolean, chunk string").repartition("row", "start")
    coded = pieces.mapInArrow(encode_each, "row long, start long, ids binary, lead array<long>, skip array<long>, stop long")
    joined = coded.groupBy("row").applyInArrow(stitch_all, "row long, ids binary, at long")
    joined = joined.select(F.col("row").alias(row), F.col("ids").alias(ids), F.col("at").alias(found))
    long_rows = kept.join(joined, row).select(*docs.columns, ids, found).mapInArrow(finish, schema)
    return short.unionByName(long_rows)


def decode(coded: DataFrame, path: str | None = None, ids: str = "ids", decoded: str = "decoded") -> DataFrame:
    """The rows with the bytes that their ids stand for, in place of the ids."""
    path, pattern_ = path or vocabulary_path(), pattern()
    schema = T.StructType([*(f for f in coded.schema.fields if f.name != ids), T.StructField(decoded, T.BinaryType())])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = codec(path, pattern_)
        for batch in _slices(batches):
            out = [enc.decode(np.frombuffer(b or b"", "<u4")) for b in batch.column(ids).to_pylist()]
            yield _with_column(batch.select([n for n in batch.schema.names if n != ids]), decoded, pa.array(out, pa.binary()))

    return coded.mapInArrow(each, schema)


def digests(docs: DataFrame) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and the decoded bytes' decoded_sha256 of every document."""
    coded = encode(docs.select("doc_id", "text")).select("doc_id", "ids", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"))
    return decode(coded).select("doc_id", "n_tokens", "ids_sha256", F.sha2("decoded", 256).alias("decoded_sha256"))
