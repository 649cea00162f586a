"""Stupid-backoff scores computed relationally over count tables partitioned by hash.

Documents are dealt to blocks. A block explodes its n-grams, one order at a time, and sends
each distinct one once, with its count, to the hash bucket it belongs to; rows hold the
sorted n-grams of one block and bucket as an array, packed. A bucket sums the counts of
all blocks (its part of the count table) and joins them to the same rows, which go back
to their blocks and meet the documents again; there scores are summed per document.

A row exists only where a block has an n-gram of the bucket, so there are never more rows
than distinct n-grams of blocks; a frequent n-gram is one entry a block, however often it
occurs, so no bucket grows with it. By default a document is scored by what the others
say: its own occurrences are taken off every count. Counts are whole, also those of 1.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.llm.common import documents, partitions, release, saved, trim

ORDER, ALPHA, MIN_COUNT = 3, 0.4, 1
BLOCK_BYTES = 8e6
#: Bytes of packed n-grams that go into one Arrow batch.
BATCH_BYTES = 4 << 20


def _groups(batches, key: str):
    """Consecutive rows of equal key, gathered from sorted batches."""
    import pyarrow as pa

    held, now = [], None
    for batch in batches:
        values = batch.column(key).to_pylist()
        at = 0
        while at < len(values):
            to = at + 1
            while to < len(values) and values[to] == values[at]:
                to += 1
            if held and values[at] != now:
                yield now, pa.Table.from_batches(held).combine_chunks()
                held = []
            now = values[at]
            held.append(batch.slice(at, to - at))
            at = to
    if held:
        yield now, pa.Table.from_batches(held).combine_chunks()
        held.clear()
    trim()


def _grams(texts, order: int):
    """Per order: hashes of the n-grams by their last word and whether one ends there; words per row."""
    import numpy as np

    from tailsieve.llm import kernels as K

    data, off = K.utf8(texts)
    starts, ends, counts = K.word_spans(data, off)
    h = K.span_hashes(data, starts, ends)
    place = np.arange(len(h)) - np.repeat(np.cumsum(counts) - counts, counts)
    out = []
    for k in range(1, order + 1):
        ends_here = np.flatnonzero(place >= k - 1)
        out.append((ends_here, K.rolling(h, k, 3)[ends_here - (k - 1)] if len(ends_here) else np.zeros(0, K.U)))
    return out, counts


def pack(keys) -> bytes:
    """Sorted 64-bit numbers as differences of 6 bytes where they fit, else of 8."""
    import numpy as np

    step = np.diff(keys, prepend=np.uint64(0))
    narrow = len(step) < 2 or int(step[1:].max()) < 1 << 48
    head = step[:1].tobytes()
    rest = step[1:].astype("<u8")
    return bytes((6 if narrow else 8,)) + head + (np.ascontiguousarray(rest.view(np.uint8).reshape(-1, 8)[:, :6]).tobytes() if narrow else rest.tobytes())


def unpack(blob: bytes):
    import numpy as np

    width, head = blob[0], np.frombuffer(blob, "<u8", 1, 1)
    rest = np.frombuffer(blob, np.uint8, offset=9).reshape(-1, width)
    wide = np.zeros((len(rest), 8), np.uint8)
    wide[:, :width] = rest
    return np.cumsum(np.concatenate((head, wide.view("<u8").ravel())))


def _batched(rows, names: list[str], kinds: list):
    """Tuples whose last but one entry is a blob, gathered to Arrow batches of some size."""
    import pyarrow as pa

    held, size = [], 0
    for row in rows:
        held.append(row)
        size += sum(len(x) for x in row if isinstance(x, bytes)) + 64
        if size > BATCH_BYTES:
            yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*held), kinds)], names)
            held, size = [], 0
    if held:
        yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*held), kinds)], names)


def _count(k: int, buckets: int):
    def cells(batches):
        import zlib

        import numpy as np

        from tailsieve.llm import kernels as K

        for blk, t in _groups(batches, "blk"):
            h = _grams(t.column("text"), k)[0][-1][1]
            keys, n = np.unique(h, return_counts=True)
            cut = np.searchsorted((keys >> K.U(32)) * K.U(buckets) >> K.U(32), np.arange(buckets + 1, dtype=K.U))
            for b in np.flatnonzero(np.diff(cut)).tolist():
                part = slice(cut[b], cut[b + 1])
                yield blk, k, b, pack(keys[part]), zlib.compress(n[part].astype("<u4").tobytes(), 1)

    def run(batches):
        import pyarrow as pa

        yield from _batched(cells(batches), ["blk", "ord", "bucket", "grams", "counts"], [pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary()])

    return run


def _total(batches):
    """The sums of a bucket's n-grams over all blocks, given back to each block's row."""
    import zlib

    import numpy as np
    import pyarrow as pa

    def cells():
        for _, t in _groups(batches, "cell"):
            keys = [unpack(x) for x in t.column("grams").to_pylist()]
            n = np.concatenate([np.frombuffer(zlib.decompress(x), "<u4") for x in t.column("counts").to_pylist()])
            sizes = [len(k) for k in keys]
            _, at = np.unique(np.concatenate(keys), return_inverse=True)
            total = np.split(np.bincount(at, n)[at].astype("<u8"), np.cumsum(sizes)[:-1])
            rows = zip(*(t.column(c).to_pylist() for c in ("blk", "ord", "bucket")))
            yield from ((*r, zlib.compress(x.tobytes(), 1)) for r, x in zip(rows, total))

    yield from _batched(cells(), ["blk", "ord", "bucket", "totals"], [pa.int64(), pa.int32(), pa.int32(), pa.binary()])


def _score(order: int, alpha: float, min_count: int, leave_out: bool):
    def run(batches):
        import zlib

        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        for _, t in _groups(batches, "blk"):
            is_doc = t.column("ord").is_null()
            docs, tables = t.filter(is_doc), t.filter(pc.invert(is_doc))
            if not len(docs):
                continue
            found: dict[int, dict[int, bytes]] = {}
            for k, b, x in zip(*(tables.column(c).to_pylist() for c in ("ord", "bucket", "totals"))):
                found.setdefault(k, {})[b] = x
            grams, counts = _grams(docs.column("text"), order)
            words = int(counts.sum())
            row = np.repeat(np.arange(len(counts)), counts)
            count = []
            for k, (ends_here, h) in enumerate(grams, 1):
                c = np.zeros(words)
                if len(h):
                    keys, at = np.unique(h, return_inverse=True)
                    total = np.concatenate([np.frombuffer(zlib.decompress(found[k][b]), "<u8") for b in sorted(found[k])])[at]
                    if leave_out:
                        _, same, own = np.unique(row[ends_here] * len(keys) + at, return_inverse=True, return_counts=True)
                        total = total - own[same]
                    c[ends_here] = total if k == 1 else np.where(total >= min_count, total, 0)
                count.append(c)
            score = np.log(np.maximum(count[0], 1))  # log of the number of words is taken off at the end
            alone = np.ones(words, bool)
            for k in range(2, order + 1):
                here = grams[k - 1][0]
                hit = here[count[k - 1][here] > 0]
                score[here] += np.log(alpha)
                score[hit] = np.log(count[k - 1][hit]) - np.log(count[k - 2][hit - 1])
                alone[hit] = False
            yield pa.record_batch([docs.column("doc_id").combine_chunks(), pa.array(counts.astype(np.int64)), pa.array(np.bincount(row[alone], minlength=len(counts)).astype(np.int64)), pa.array(np.bincount(row, score, len(counts)).astype(np.float64))], ["doc_id", "n_words", "n_unigram", "raw"])

    return run


def backoff_scores(docs: DataFrame, bytes_in: float, order: int = ORDER, alpha: float = ALPHA, min_count: int = MIN_COUNT, leave_out: bool = True) -> DataFrame:
    """(doc_id, n_words, n_unigram, log_score, mean_log) for each row of docs (doc_id, text).

    Counts are those of the whole table, less the row's own occurrences if leave_out; n-grams
    of two words and more with a count below min_count are unknown. S(word | context) is the
    relative count where the n-gram is known, else alpha times S with a context shorter by a
    word, down to the word's share of all words (a word with no count has one occurrence).
    log_score sums over the document's words, n_unigram counts words scored without context.
    Null and wordless texts have 0 words, score 0, mean null. Every row counts, repeated ids
    too; other columns are ignored.
    """
    spark = docs.sparkSession
    blocks = int(max(1, bytes_in // BLOCK_BYTES + 1))
    buckets = partitions(spark, bytes_in, 16e6)
    rows = docs.select(F.pmod(F.xxhash64(F.col("doc_id").cast("long")), F.lit(blocks)).alias("blk"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    by_block = rows.select("blk", "text").repartition(blocks, "blk").sortWithinPartitions("blk")
    totals = None
    for k in range(1, order + 1):  # one order after the other, so that only its n-grams lie on disk
        counted = by_block.mapInArrow(_count(k, buckets), "blk long, ord int, bucket int, grams binary, counts binary")
        cells = counted.withColumn("cell", F.col("ord") * buckets + F.col("bucket")).repartition(buckets, "cell").sortWithinPartitions("cell")
        part = saved(cells.mapInArrow(_total, "blk long, ord int, bucket int, totals binary"), "totals")
        totals = totals.unionByName(part) if totals is not None else part
        release(spark)
    both = rows.select("blk", "doc_id", "text", F.lit(None).cast("int").alias("ord"), F.lit(None).cast("int").alias("bucket"), F.lit(None).cast("binary").alias("totals"))
    both = both.unionByName(totals, allowMissingColumns=True).repartition(blocks, "blk").sortWithinPartitions("blk")
    scored = saved(both.mapInArrow(_score(order, alpha, min_count, leave_out), "doc_id long, n_words long, n_unigram long, raw double"), "scores")
    n = scored.agg(F.sum("n_words").cast("double").alias("n"))
    words = F.greatest(F.col("n") - (F.col("n_words") if leave_out else F.lit(0)), F.lit(1.0))
    log_score = F.when(F.col("n_words") > 0, F.col("raw") - F.col("n_unigram") * F.log(words)).otherwise(0.0)
    out = scored.join(F.broadcast(n)).withColumn("log_score", log_score)  # n is a single row
    return out.select("doc_id", "n_words", "n_unigram", "log_score", F.when(F.col("n_words") > 0, F.col("log_score") / F.col("n_words")).alias("mean_log"))


def op4_backoff_scores(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    out = backoff_scores(docs, docs.agg(F.sum("n_chars")).first()[0] or 0)
    return out.select("doc_id", "n_words", "n_unigram", F.round("log_score", 4).alias("log_score"))


#: DuckDB: counts of one to three words less those of the document itself, by window sums.
SQL = """
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
w AS (SELECT doc_id, unnest(ws) AS w, unnest(generate_series(1, len(ws))) AS i FROM d),
p AS (SELECT *, lag(w) OVER o AS v, lag(w, 2) OVER o AS u FROM w WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
c AS (SELECT doc_id, i, count(*) OVER (PARTITION BY w) - count(*) OVER (PARTITION BY doc_id, w) AS n1,
  CASE WHEN v IS NULL THEN 0 ELSE count(*) OVER (PARTITION BY v, w) - count(*) OVER (PARTITION BY doc_id, v, w) END AS n2,
  CASE WHEN u IS NULL THEN 0 ELSE count(*) OVER (PARTITION BY u, v, w) - count(*) OVER (PARTITION BY doc_id, u, v, w) END AS n3,
  (SELECT count(*) FROM w) - count(*) OVER (PARTITION BY doc_id) AS others FROM p),
s AS (SELECT doc_id, n2 = 0 AND n3 = 0 AS alone, CASE WHEN n3 > 0 THEN ln(n3) - ln(lag(n2) OVER o) WHEN n2 > 0 THEN ln(n2) - ln(lag(n1) OVER o) + CASE WHEN i > 2 THEN ln(0.4) ELSE 0 END
  ELSE ln(greatest(n1, 1)) - ln(greatest(others, 1)) + least(i - 1, 2) * ln(0.4) END AS l FROM c WINDOW o AS (PARTITION BY doc_id ORDER BY i))
SELECT d.doc_id, len(ws)::BIGINT AS n_words, (count(*) FILTER (alone))::BIGINT AS n_unigram, round(coalesce(sum(l), 0), 4) AS log_score
FROM d LEFT JOIN s USING (doc_id) GROUP BY d.doc_id, len(ws)
"""
