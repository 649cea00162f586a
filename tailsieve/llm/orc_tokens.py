"""Token ids in ORC: run-length encoded integers, row indexes, Bloom filters on document ids."""

from __future__ import annotations

import re
from array import array
from functools import lru_cache
from itertools import accumulate
from unicodedata import is_normalized

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tailsieve.llm.common import chunks, documents, partitions, scratch

END = 1
#: Columns of the files; a range's length follows from end_in_part without its ids.
ROWS = "doc_id long, part int, start_in_part long, end_in_part long, ids array<int>"
#: Distinct words whose ids a Python worker remembers, in each of two generations.
MEMORY = 350_000


def tokenizer_path() -> str:
    from tailsieve import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


# Fixed value: the vocabulary's own pre-tokenizer pattern.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Texts with these are left whole to the library: special tokens, letters whose lower case
#: depends on their place or has marks, separators on which pattern engines differ.
ODD = ("<|", "\u0130", "\u03a3", "\x1c", "\x1d", "\x1e", "\x1f")

#: Finds characters behind Latin. Words without any are given to the model as they are: their lower case, normal form and
#: classes are the same in every version of Unicode. All other words pass the library's own normaliser and pattern.
BEYOND = re.compile("[\u0250-\U0010ffff]").search


class Encoder:
    """Ids of texts by the library. Words between which its merges never reach are encoded once and remembered.

    That holds for texts in normal form NFC without the odd cases above; all others are given
    to the library whole.
    """

    def __init__(self, path: str):
        import numpy as np
        import regex
        from tokenizers import Tokenizer, pre_tokenizers

        self.tok = Tokenizer.from_file(path)
        # the same model without the search for pieces, for words that are in pieces and in lower case already
        self.bare = Tokenizer(self.tok.model)
        self.bare.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.find = regex.compile(PIECES).findall
        self.joined = regex.compile(r"[.,](?<!\p{L}[.,])(?=\s)").search
        vocab = self.tok.get_vocab()
        self.last = np.zeros(max(vocab.values()) + 1, bool)
        self.last[[i for t, i in vocab.items() if t.endswith("</w>")]] = True
        self.known: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def learn(self, words: list[str]) -> None:
        """Encodes words side by side; a token with the end-of-word mark ends each piece of one."""
        other: list[str] = []
        if BEYOND("".join(words)):
            other = [w for w in words if BEYOND(w)]
            words = [w for w in words if not BEYOND(w)]
        for tok, some in ((self.bare, words), (self.tok, other)):
            self._learn_all(tok, some)

    def _learn_all(self, tok, words: list[str]) -> None:
        plain = [w for w in words if w.isalpha()]  # one piece each
        for i in range(0, len(plain), 1000):
            some = plain[i : i + 1000]
            self._learn(tok, some, " ".join(some), range(1, len(some) + 1))
        mixed = [w for w in words if not w.isalpha()]
        for i in range(0, len(mixed), 1000):
            some = mixed[i : i + 1000]
            pieces = [self.find(w) for w in some]
            self._learn(tok, some, " ".join([x for p in pieces for x in p]), list(accumulate(map(len, pieces))))

    def _learn(self, tok, words: list[str], text: str, upto) -> None:
        import numpy as np

        ids = np.array(tok.encode_batch_fast([text], add_special_tokens=False)[0].ids, np.uint32)
        ends = np.flatnonzero(self.last[ids]) + 1 if len(ids) else np.zeros(0, np.int64)
        if len(ends) != (upto[-1] if len(upto) else 0) or len(ends) and ends[-1] != len(ids):
            self.known.update((w, self.whole(w)) for w in words)
            return
        cut = np.concatenate(([0], 4 * ends))[np.array([0, *upto])].tolist()
        raw = ids.tobytes()
        self.known.update(zip(words, [raw[a:b] for a, b in zip(cut, cut[1:])]))

    def whole(self, text: str) -> bytes:
        return array("I", self.tok.encode(text, add_special_tokens=False).ids).tobytes()

    def plain(self, text: str) -> str | None:
        """Lower-case text with a full stop or comma behind a letter set apart; None for odd texts."""
        if not is_normalized("NFC", text) or any(x in text for x in ODD):
            return None
        low = text.lower()
        if not self.joined(low):  # no other sign stands before a stop or comma at the end of a word
            low = low.replace(", ", " , ").replace(". ", " . ").replace(".\n", " .\n")
        return low

    def _known(self, words: list[str]) -> list[bytes]:
        """Ids of different words, remembered or learnt."""
        if len(self.known) > MEMORY:  # two generations: what is still in use moves on
            self.known, self.old = {}, self.known
        known, old = self.known, self.old
        known[""] = b""  # before and behind white space at the borders of a text
        values = list(map(known.get, words))
        absent = [i for i, x in enumerate(values) if x is None]
        new = []
        for i in absent:
            w = words[i]
            if (ids := old.get(w)) is None:
                new.append(w)
            else:
                known[w] = ids
        self.learn(new)
        for i in absent:
            values[i] = known[words[i]]
        return values

    def flat(self, texts: list[str], end: list[int] = []):  # noqa: B006
        """Ids of all texts in a row, each followed by the ids in end, and the number of ids up to each border of texts.

        Words are numbered by Arrow, so Python sees each different word of these texts once.
        """
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        low = [self.plain(x) for x in texts]
        split = pc.utf8_split_whitespace(pa.array([x or "" for x in low], pa.large_string()))
        borders = np.asarray(split.offsets).astype(np.int64)
        words = split.flatten().dictionary_encode()
        codes = words.indices.to_numpy()
        values = self._known(words.dictionary.to_numpy(zero_copy_only=False).tolist())
        # behind the words of a text: the ids of an odd text as one more word, then the end
        odd = [i for i, x in enumerate(low) if x is None]
        tail = np.full(len(texts), len(values))
        stop = array("I", end).tobytes()
        values.append(stop)
        for i in odd:
            tail[i] = len(values)
            values.append(self.whole(texts[i]) + stop)
        codes = np.insert(codes.astype(np.int64), borders[1:], tail)
        borders += np.arange(len(borders))
        size = np.fromiter(map(len, values), np.int64, len(values)) // 4
        first, n = (np.cumsum(size) - size)[codes], size[codes]
        upto = np.concatenate(([0], np.cumsum(n)))
        at = np.repeat(first - upto[:-1], n) + np.arange(upto[-1])
        return np.frombuffer(b"".join(values), np.uint32)[at], upto[borders]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of each text."""
        ids, upto = self.flat(texts)
        return [ids[a:b].tobytes() for a, b in zip(upto[:-1].tolist(), upto[1:].tolist())]


@lru_cache(1)
def encoder(path: str) -> Encoder:
    """One per Python worker, so that tasks share what it remembers."""
    return Encoder(path)


def _encode(path: str, end: int):
    """Ids of sorted documents with the ids before them in this task."""

    def run(batches):
        import numpy as np
        import pyarrow as pa
        from pyspark import TaskContext

        from tailsieve.llm import orc_tokens

        enc = orc_tokens.encoder(path)
        part, before = TaskContext.get().partitionId(), 0
        for batch in chunks(batches, most=8 << 20):
            flat, offsets = enc.flat([x or "" for x in batch.column("text").to_pylist()], [end])
            out = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat.view(np.int32)))
            yield pa.record_batch([batch.column("doc_id"), pa.array(np.full(batch.num_rows, part, np.int32)), pa.array(before + offsets[:-1]), pa.array(before + offsets[1:]), out], ["doc_id", "part", "start_in_part", "end_in_part", "ids"])
            before += int(offsets[-1])

    return run


def write_tokens(docs: DataFrame, path: str, bytes_in: float, tokenizer: str | None = None, end: int = END) -> None:
    """Writes (doc_id, part, start_in_part, end_in_part, ids) of docs (doc_id, text) as ORC files in ascending doc_id order.

    Files hold consecutive ranges of ids, rows are sorted inside, so stripe and row-group
    statistics and the Bloom filters let readers of few documents skip the rest. A null
    text has the end id only; null ids come first; rows that repeat an
    id are all written, in the order of their texts, so a task run again writes the same.
    """
    n = partitions(docs.sparkSession, bytes_in, 48e6)
    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id", "text")
    made = ordered.mapInArrow(_encode(tokenizer or tokenizer_path(), end), ROWS)
    made.write.option("compression", "zstd").option("orc.stripe.size", 16 << 20).option("orc.row.index.stride", 2000).option("orc.bloom.filter.columns", "doc_id").option("orc.bloom.filter.fpp", 0.01).orc(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """The rows of write_tokens(); stripes are read in parallel, filters on doc_id prune by metadata."""
    return spark.read.schema(ROWS).orc(path)


def _digest(batches):
    import zlib

    import numpy as np
    import pyarrow as pa

    for batch in batches:
        ids = batch.column("ids")
        values, off = ids.values.to_numpy(zero_copy_only=False).astype("<u4"), np.asarray(ids.offsets)
        raw = memoryview(values).cast("B")
        crc = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(off[:-1].tolist(), off[1:].tolist())]
        yield pa.record_batch([batch.column("doc_id"), batch.column("part"), batch.column("start_in_part"), pa.array(np.diff(off).astype(np.int64)), pa.array(crc, pa.int64())], ["doc_id", "part", "start_in_part", "n_tokens", "ids_crc32"])


def token_index(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) from the files; start counts the ids of all documents before."""
    from pyspark.sql import Window

    tokens = read_tokens(spark, path)
    # one row per file range; the running sum goes over ranges, never over documents
    parts = tokens.groupBy("part").agg(F.max("end_in_part").alias("held"))
    before = F.coalesce(F.sum("held").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = tokens.drop("end_in_part").mapInArrow(_digest, "doc_id long, part int, start_in_part long, n_tokens long, ids_crc32 long")
    return rows.join(F.broadcast(parts.select("part", before.alias("base"))), "part").select("doc_id", (F.col("base") + F.col("start_in_part")).alias("start"), "n_tokens", "ids_crc32")


def op7_orc_tokens(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    path = scratch(spark, "tokens")
    write_tokens(docs, path, docs.agg(F.sum("n_chars")).first()[0] or 0)
    return token_index(spark, path)
