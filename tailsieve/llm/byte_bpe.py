"""Byte-level BPE by monoid tree reduction.

A piece (one match of the pattern) is encoded by halves, down to single bytes and
single ranks. Two encoded neighbours are joined by encoding again a window of tokens
around their border that grows until it provably stabilises: if the window's result
begins and ends with a token of each side that did not change, every merge that the
whole would make lies inside the two sides or inside the window (see Ranks.join()).
Short spans, windows and pairs of tokens come back all the time, so a worker remembers
their results within a bound. Decoding concatenates bytes up a tree.
"""

from __future__ import annotations

import base64
from array import array
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.llm.common import chunks, documents

#: Distinct pieces, spans and pairs of tokens whose results a Python worker remembers, each.
MEMORY = 250_000
#: Bytes of the longest piece or span that is remembered.
SHORT = 64
#: Children of a node of the decoding tree.
FAN = 16


def ranks_path() -> str:
    from tailsieve import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def pattern() -> str:
    from tailsieve import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def merge_all(piece: bytes, ranks: dict[bytes, int]) -> list[bytes]:
    """The tokens of a piece: the pair of least rank is merged, the leftmost first, until none has a rank.

    A heap over a linked list, so long pieces take time in proportion to n log n.
    """
    import heapq

    if piece in ranks:
        return [piece]
    n = len(piece)
    tok: list = [piece[i : i + 1] for i in range(n)]
    left, right = list(range(-1, n - 1)), list(range(1, n + 1))
    heap = []
    for i in range(n - 1):
        r = ranks.get(piece[i : i + 2])
        if r is not None:
            heap.append((r, i, tok[i], tok[i + 1]))
    heapq.heapify(heap)
    while heap:
        _, i, a, b = heapq.heappop(heap)
        if tok[i] is not a or (j := right[i]) >= n or tok[j] is not b:
            continue
        ab = a + b
        tok[i], tok[j] = ab, None
        right[i] = right[j]
        if right[j] < n:
            left[right[j]] = i
            r = ranks.get(ab + tok[right[j]])
            if r is not None:
                heapq.heappush(heap, (r, i, ab, tok[right[j]]))
        if left[i] >= 0:
            r = ranks.get(tok[left[i]] + ab)
            if r is not None:
                heapq.heappush(heap, (r, left[i], tok[left[i]], ab))
    return [t for t in tok if t is not None]


class Ranks:
    """The merges of a vocabulary and the tree that encodes by them."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.spans: dict[bytes, list[bytes]] = {}
        self.pairs: dict[tuple[bytes, bytes], bool] = {}
        self.windows: dict[bytes, list[bytes]] = {}

    def settled(self, a: bytes, b: bytes) -> bool:
        """Whether two tokens stay apart when only they are encoded: then no merge ever crosses their border."""
        known = self.pairs.get((a, b))
        if known is None:
            if len(self.pairs) > MEMORY:
                self.pairs.clear()
            known = self.pairs[a, b] = self.window(a + b) == [a, b]
        return known

    def window(self, span: bytes) -> list[bytes]:
        """The tokens of a few neighbouring tokens' bytes, by merging."""
        known = self.windows.get(span)
        if known is None:
            known = merge_all(span, self.ranks)
            if len(span) <= SHORT:
                if len(self.windows) > MEMORY:
                    self.windows.clear()
                self.windows[span] = known
        return known

    def join(self, left: list[bytes], right: list[bytes]) -> list[bytes]:
        """Tokens of the concatenation of what two token lists spell.

        A list of tokens is the encoding of its bytes if each two neighbours alone encode to
        themselves. So two sides whose border settles are simply put together; otherwise it is
        enough to encode again a window around the border and to grow it on a side until its
        outermost token and the untouched one beside it settle.
        """
        if not left or not right:
            return left or right
        if self.settled(left[-1], right[0]):
            return left + right
        i, j = 1, 1
        while True:
            window = self.window(b"".join(left[-i:]) + b"".join(right[:j]))
            more_left = i < len(left) and not self.settled(left[-i - 1], window[0])
            more_right = j < len(right) and not self.settled(window[-1], right[j])
            if not more_left and not more_right:
                return left[: len(left) - i] + window + right[j:]
            i, j = min(len(left), i * 2) if more_left else i, min(len(right), j * 2) if more_right else j

    def encode(self, piece: bytes) -> list[bytes]:
        """The tokens of a piece: a single rank or byte is a leaf, everything else joins its halves."""
        if len(piece) <= 1 or piece in self.ranks:
            return [piece] if piece else []
        known = self.spans.get(piece)
        if known is None:
            half = len(piece) // 2
            known = self.join(self.encode(piece[:half]), self.encode(piece[half:]))
            if len(piece) <= SHORT:
                if len(self.spans) > MEMORY:
                    self.spans.clear()
                self.spans[piece] = known
        return known


def decode_tree(ids: list[int], table: list[bytes]) -> bytes:
    """Bytes of ids: a leaf an id, each node the concatenation of its children, level by level."""
    parts = [table[i] for i in ids]
    while len(parts) > 1:
        parts = [b"".join(parts[i : i + FAN]) for i in range(0, len(parts), FAN)]
    return parts[0] if parts else b""


class Codec:
    def __init__(self, path: str, pat: str):
        import regex

        self.ranks = load_ranks(path)
        self.tree = Ranks(self.ranks)
        self.table = [b""] * (max(self.ranks.values()) + 1)
        for token, i in self.ranks.items():
            self.table[i] = token
        self.find = regex.compile(pat).findall
        self.known: dict[str, bytes] = {}

    def packed(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        return b"".join(self.pieces(text))

    def pieces(self, text: str) -> list[bytes]:
        """The same, piece by piece."""
        known, out = self.known, []
        if len(known) > MEMORY:
            known.clear()
        for piece in self.find(text):
            got = known.get(piece)
            if got is None:
                got = array("I", [self.ranks[t] for t in self.tree.encode(piece.encode())]).tobytes()
                if len(piece) <= SHORT:
                    known[piece] = got
            out.append(got)
        return out

    def encode(self, text: str) -> list[int]:
        return array("I", self.packed(text)).tolist()

    def decode(self, ids: list[int]) -> bytes:
        return decode_tree(ids, self.table)


@lru_cache(1)
def codec_of(path: str, pat: str) -> Codec:
    """One per Python worker, so that tasks share what it remembers."""
    return Codec(path, pat)


def _run(path: str, pat: str):
    def run(batches):
        import hashlib

        import pyarrow as pa

        from tailsieve.llm import byte_bpe

        codec = byte_bpe.codec_of(path, pat)
        for batch in chunks(batches):
            n, joined, ids_sha, text_sha = [], [], [], []
            for text in batch.column("text").to_pylist():
                pieces = codec.pieces(text or "")
                raw = b"".join(pieces)
                n.append(len(raw) // 4)
                joined.append(len(pieces) - list(map(len, pieces)).count(4))
                ids_sha.append(hashlib.sha256(raw).hexdigest())
                text_sha.append(hashlib.sha256(codec.decode(array("I", raw).tolist())).hexdigest())
            columns = [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string()), pa.array(joined, pa.int64())]
            yield pa.record_batch(columns, ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "n_joined"])

    return run


def _ids(path: str, pat: str):
    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.llm import byte_bpe

        codec = byte_bpe.codec_of(path, pat)
        for batch in chunks(batches):
            raw = [codec.packed(x or "") for x in batch.column("text").to_pylist()]
            cut = np.concatenate(([0], np.cumsum([len(x) // 4 for x in raw])))
            ids = pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(np.frombuffer(b"".join(raw), np.int32)))
            yield pa.record_batch([batch.column("doc_id"), ids], ["doc_id", "ids"])

    return run


def _texts(path: str, pat: str):
    def run(batches):
        import pyarrow as pa

        from tailsieve.llm import byte_bpe

        codec = byte_bpe.codec_of(path, pat)
        for batch in batches:
            yield pa.record_batch([batch.column("doc_id"), pa.array([codec.decode(x or []) for x in batch.column("ids").to_pylist()], pa.binary())], ["doc_id", "bytes"])

    return run


def _narrow(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def encode(docs: DataFrame) -> DataFrame:
    """(doc_id, ids) for each row of docs (doc_id, text); a null or empty text has no ids. Other columns are ignored."""
    return _narrow(docs).mapInArrow(_ids(ranks_path(), pattern()), "doc_id long, ids array<int>")


def decode(ids: DataFrame) -> DataFrame:
    """(doc_id, bytes) for each row of ids (doc_id, ids)."""
    return ids.select("doc_id", "ids").mapInArrow(_texts(ranks_path(), pattern()), "doc_id long, bytes binary")


def digests(docs: DataFrame) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256, n_joined): encodes each text, decodes the ids, and digests both.

    n_joined counts the pieces of several tokens, those that the tree puts together. Every row
    is kept, repeated ids and null ids too; a null text counts as empty and has no ids.
    """
    return _narrow(docs).mapInArrow(_run(ranks_path(), pattern()), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, n_joined long")


def op9_byte_bpe(spark, sf_dir: str) -> DataFrame:
    return digests(documents(spark, sf_dir))
