"""Byte-level BPE encoding and decoding with a hierarchical-bitmap rank queue.

The pre-tokens not met before are doubly linked lists of parts, laid end to end.
Every adjacent pair whose joined bytes are in the vocabulary waits in the bucket of
its merge rank; two levels of bitmaps say which buckets are filled, so find-first-set
gives the least rank. A bucket holds list positions, taken leftmost first; entries
whose pair has changed since are skipped when they come up. Cost for n bytes is
O(n log n) at worst, however long a pre-token is.

Results: a null or empty text has no ids. Texts that hold the strings of special
tokens are ordinary text. Rows keep their order and number; repeated rows are
encoded alike.
"""

from __future__ import annotations

import base64
import re
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tidy, worker_cache

VOCABULARY = "byte_bpe_50k.tiktoken"
WORD_BITS = 256
#: Pre-tokens in each of the two generations that a worker remembers.
CACHE_SIZE = 120_000
#: Pre-tokens that share one queue: few enough that its lists stay in the processor's cache.
MERGE_PIECES = 4000


def load_ranks(path: str) -> dict[bytes, int]:
    """Read a rank file: base64 bytes and a rank on each line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class RankQueue:
    """Least-rank-first queue of list positions: buckets by merge rank under two levels of bitmaps."""

    __slots__ = ("top", "words", "buckets")

    def __init__(self) -> None:
        self.top = 0
        self.words: dict[int, int] = {}
        self.buckets: dict[int, list[int]] = {}

    def open(self, rank: int, positions: list[int]) -> None:
        """Give an empty rank its bucket."""
        self.buckets[rank] = positions
        word, bit = divmod(rank, WORD_BITS)
        self.words[word] = self.words.get(word, 0) | 1 << bit
        self.top |= 1 << word

    def take(self) -> tuple[int, list[int]]:
        """The bucket of the least rank, which is then empty. The queue must hold something."""
        top = self.top
        word = (top & -top).bit_length() - 1
        bits = self.words[word]
        rank = word * WORD_BITS + (bits & -bits).bit_length() - 1
        bits &= bits - 1
        if bits:
            self.words[word] = bits
        else:
            del self.words[word]
            self.top = top & (top - 1)
        return rank, self.buckets.pop(rank)


class Merger:
    """Merges the bytes of many pre-tokens at once: one linked list and one rank queue for all of them."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks = ranks
        self.single = np.array([ranks[bytes([b])] for b in range(256)], np.int32)
        self.joined: dict[int, int] = {}
        for token, rank in ranks.items():
            for cut in range(1, len(token)):
                left = ranks.get(token[:cut])
                right = ranks.get(token[cut:])
                if left is not None and right is not None:
                    self.joined[left << 20 | right] = rank
        self.pairs = np.array([self.joined.get(int(a) << 20 | int(b), -1) for a in self.single for b in self.single], np.int32)

    def __call__(self, pieces: list[bytes]) -> list[bytes]:
        """Ids of each non-empty piece, as int32 bytes."""
        data = np.frombuffer(b"".join(pieces), np.uint8)
        n = len(data)
        ends = np.cumsum([len(p) for p in pieces])
        starts = np.concatenate([[0], ends[:-1]])
        pair = np.full(n, -1, np.int32)
        pair[:-1] = self.pairs[data[:-1].astype(np.int32) * 256 + data[1:]]
        pair[ends - 1] = -1
        links = np.arange(1, n + 1)
        links[ends - 1] = n
        after = links.tolist()
        links = np.arange(-1, n - 1)
        links[starts] = -1
        before = links.tolist()
        token = self.single[data].tolist()
        waiting = pair.tolist()
        queue = RankQueue()
        order = np.argsort(pair, kind="stable")
        order = order[np.searchsorted(pair[order], 0) :]
        firsts = np.flatnonzero(np.diff(pair[order], prepend=-1))
        for rank, group in zip(pair[order[firsts]].tolist(), np.split(order, firsts[1:]), strict=False):
            queue.open(rank, group.tolist())
        joined, buckets, start = self.joined.get, queue.buckets, queue.open
        while queue.top:
            rank, bucket = queue.take()
            bucket.sort()
            for at, i in enumerate(bucket):
                if waiting[i] != rank:
                    continue
                gone = after[i]
                far = after[gone]
                token[i], token[gone] = rank, -1
                after[i] = far
                waiting[i] = waiting[gone] = -1
                back = False
                if far < n:
                    before[far] = i
                    new = joined(rank << 20 | token[far])
                    if new is not None:
                        waiting[i] = new
                        back = new < rank
                        if new in buckets:
                            buckets[new].append(i)
                        else:
                            start(new, [i])
                left = before[i]
                if left >= 0:
                    new = joined(token[left] << 20 | rank)
                    if new is None:
                        waiting[left] = -1
                    else:
                        waiting[left] = new
                        back = back or new < rank
                        if new in buckets:
                            buckets[new].append(left)
                        else:
                            start(new, [left])
                if back and at + 1 < len(bucket):  # a lesser rank came up: it goes first
                    start(rank, bucket[at + 1 :])
                    break
        token = np.array(token, np.int32)
        live = token >= 0
        ids = token[live].tobytes()
        stops = (np.cumsum(np.add.reduceat(live, starts, dtype=np.int64)) * 4).tolist()
        return [ids[a:b] for a, b in zip([0, *stops], stops, strict=False)]


# The letters, digits and white space of the first 256 code points.
_LETTER = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\xff"
_NUMBER = "0-9\xb2\xb3\xb9\xbc-\xbe"
_SPACE = "\\t-\\r \x85\xa0"
_LATIN = f"'s|'t|'re|'ve|'m|'ll|'d| ?[{_LETTER}]+| ?[{_NUMBER}]+| ?[^{_SPACE}{_LETTER}{_NUMBER}]+|[{_SPACE}]+(?![^{_SPACE}])|[{_SPACE}]+"


class Splitter:
    """Cuts a text into pre-tokens; texts within the first 256 code points take a plainer, equal pattern."""

    def __init__(self, pattern: str) -> None:
        import regex

        self.any = regex.compile(pattern.replace(r"\s", r"\p{White_Space}").replace(r"\S", r"\P{White_Space}")).findall
        self.latin = re.compile(_LATIN).findall

    def __call__(self, text: str) -> list[str]:
        if text.isascii():
            return self.latin(text)
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return self.any(text)
        return self.latin(text)


class Codec:
    """Encoder and decoder of one vocabulary, for columns of texts."""

    def __init__(self, ranks: dict[bytes, int], pattern: str) -> None:
        self.ranks, self.split, self.merge = ranks, Splitter(pattern), Merger(ranks)
        #: Ids (int32 bytes) of the pre-tokens seen so far.
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        parts = sorted((i, b) for b, i in ranks.items())
        size = np.zeros(parts[-1][0] + 1, np.int64)
        for i, b in parts:
            size[i] = len(b)
        self.size = size
        self.start = np.cumsum(size) - size
        self.bytes = np.frombuffer(b"".join(b for _, b in parts), np.uint8)

    def encode_texts(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text, as int32 bytes."""
        words = [self.split(t) if t else [] for t in texts]
        unseen = set().union(*words).difference(self.memo)
        if len(self.memo) + len(unseen) > CACHE_SIZE:
            self.older, self.memo = self.memo, {}
            unseen = set().union(*words)
        memo = self.memo
        for word in unseen & self.older.keys():
            memo[word] = self.older[word]
        pending, pieces = [], []
        for word in unseen.difference(memo):
            piece = word.encode("utf-8", "surrogatepass")
            whole = self.ranks.get(piece)
            if whole is None:
                pending.append(word)
                pieces.append(piece)
            else:
                memo[word] = whole.to_bytes(4, sys.byteorder)
        for i in range(0, len(pieces), MERGE_PIECES):
            memo.update(zip(pending[i : i + MERGE_PIECES], self.merge(pieces[i : i + MERGE_PIECES]), strict=True))
        find = memo.__getitem__
        return [b"".join(map(find, w)) for w in words]

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(self.encode_texts([text])[0], np.int32).tolist()

    def encode_column(self, texts: list[str | None]) -> pa.ListArray:
        rows = self.encode_texts(texts)
        at = np.zeros(len(rows) + 1, np.int32)
        np.cumsum([len(r) // 4 for r in rows], out=at[1:])
        return pa.ListArray.from_arrays(pa.array(at), pa.array(np.frombuffer(b"".join(rows), np.int32)))

    def decode_column(self, ids: pa.ListArray) -> pa.Array:
        """Bytes of each list of ids."""
        flat = ids.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        size = self.size[flat]
        ends = np.concatenate([[0], np.cumsum(size)])
        data = self.bytes[np.repeat(self.start[flat] - ends[:-1], size) + np.arange(ends[-1])]
        at = ids.offsets.to_numpy().astype(np.int64)
        at = ends[at - at[0]].astype(np.int32)
        return pa.Array.from_buffers(pa.binary(), len(ids), [None, pa.py_buffer(at.tobytes()), pa.py_buffer(data.tobytes())])


def _codec(path: str, pattern: str) -> Codec:
    return worker_cache(f"bpe:{path}", lambda: Codec(load_ranks(path), pattern))


def _default_files(path: str | None, pattern: str | None) -> tuple[str, str]:
    if path is None or pattern is None:
        from treelake import _tokenizer_assets

        path, pattern = path or _tokenizer_assets.path(VOCABULARY), pattern or _tokenizer_assets.PATTERN
    return path, pattern


#: Bytes of text that a worker encodes at once.
CHUNK_BYTES = 4 << 20


def _chunks(texts: pa.Array) -> Iterator[tuple[int, int]]:
    """Row ranges of about CHUNK_BYTES; a longer text is a range of its own."""
    sizes = pa.compute.binary_length(texts).fill_null(0).to_numpy(zero_copy_only=False)
    first, room = 0, CHUNK_BYTES
    for i, n in enumerate(sizes):
        if i > first and n > room:
            yield first, i
            first, room = i, CHUNK_BYTES
        room -= n
    if first < len(sizes):
        yield first, len(sizes)


def encode_documents(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",), path: str | None = None, pattern: str | None = None, decoded: bool = False) -> DataFrame:
    """Encode every whole text: the kept columns, ids array<int> and, if asked, decoded binary (made from the ids).

    No shuffle: one pass over batches. path and pattern name another rank file and
    pre-token pattern; by default those of the public 50k byte vocabulary.
    """
    path, pattern = _default_files(path, pattern)
    keep = tuple(keep)

    def run(batches):
        codec = _codec(path, pattern)
        for batch in batches:
            texts = batch.column(len(keep))
            for lo, hi in _chunks(texts):
                part = batch.slice(lo, hi - lo)
                ids = codec.encode_column(part.column(len(keep)).to_pylist())
                columns = [part.column(i) for i in range(len(keep))] + [ids]
                if decoded:
                    columns.append(codec.decode_column(ids))
                yield pa.RecordBatch.from_arrays(columns, names=names)
        tidy()

    names = [*keep, "ids", *(["decoded"] if decoded else [])]
    source = docs.select(*[F.col(c) for c in keep], F.col(text).cast("string").alias("text__"))
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields[:-1]] + ["ids array<int>"] + ["decoded binary"] * decoded)
    return source.mapInArrow(run, schema)


def decode_documents(encoded: DataFrame, keep: tuple[str, ...] = ("doc_id",), path: str | None = None, pattern: str | None = None) -> DataFrame:
    """Bytes of every list of ids (column ids); a null list decodes to empty bytes."""
    path, pattern = _default_files(path, pattern)
    keep = tuple(keep)

    def run(batches):
        codec = _codec(path, pattern)
        for batch in batches:
            out = codec.decode_column(batch.column(len(keep)).cast(pa.list_(pa.int32())))
            yield pa.RecordBatch.from_arrays([batch.column(i) for i in range(len(keep))] + [out], names=[*keep, "decoded"])

    source = encoded.select(*keep, F.coalesce("ids", F.array().cast("array<int>")).alias("ids"))
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields[:-1]] + ["decoded binary"])
    return source.mapInArrow(run, schema)


def digests(encoded: DataFrame) -> DataFrame:
    """Token counts and digests of the real ids and decoded bytes."""
    return encoded.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"),
        F.sha2(F.col("decoded"), 256).alias("decoded_sha256"),
    )
