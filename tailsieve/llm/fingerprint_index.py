"""Substring dedup over a log-structured fingerprint index.

A window is 20 consecutive words. Of the thirteen 8-word shingles in a window the one
with the least hash is its anchor, so equal windows have equal anchors at equal places.
The index keeps anchors: every batch adds one immutable run, bucketed and sorted by
hash, that is merge-joined, bucket by bucket and without a shuffle, with the runs before
it. Anchors seen more than once only nominate windows; a 128-bit hash of each nominated
window's words verifies it and finds the first occurrence. When runs become many they
are compacted to one. An index in a folder of its own outlives its session.
"""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tailsieve.llm.common import chunks, documents, partitions, release, remove, saved, scratch

WINDOW, SHINGLE = 20, 8
#: Batches that a whole table goes through, and runs that an index keeps before it compacts them.
BATCHES, MOST_RUNS = 4, 2
#: Keys over which further occurrences of an anchor are dealt, so that a frequent one fills no bucket.
SALTS = 8


def _anchors(h, counts, window: int, shingle: int):
    """Word index of each window's anchor, by window start; starts of windows; the shingle hashes."""
    import numpy as np

    from tailsieve.llm import kernels as K

    roll = K.rolling(h, shingle)
    doc_end = np.repeat(np.cumsum(counts), counts)
    start = np.flatnonzero(np.arange(len(h)) + window <= doc_end)
    if not len(start):
        return start, start, roll
    best, at = roll[start], start.copy()
    for j in range(1, window - shingle + 1):
        other = roll[start + j]
        less = other < best
        best = np.where(less, other, best)
        at[less] = start[less] + j
    return start, at, roll


def _emit(names, kinds, cols, step: int = 100_000):
    import pyarrow as pa

    for i in range(0, len(cols[0]), step):
        yield pa.record_batch([pa.array(c[i : i + step], t) for c, t in zip(cols, kinds)], names)


def _nominate(window: int, shingle: int):
    """Per task each distinct anchor once (salt -1; again: it occurs again in this task) and its other occurrences, salted."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.llm import kernels as K

        hashes, ids, places = [], [], []
        for batch in chunks(batches):
            data, off = K.utf8(batch.column("text"))
            starts, ends, counts = K.word_spans(data, off)
            h = K.span_hashes(data, starts, ends)
            _, at, roll = _anchors(h, counts, window, shingle)
            at = np.unique(at)
            row = np.repeat(np.arange(len(counts)), counts)[at]
            first = np.cumsum(counts) - counts
            hashes.append(roll[at]), ids.append(batch.column("doc_id").to_numpy(zero_copy_only=False)[row].astype(np.int64)), places.append((at - first[row]).astype(np.int32))
        if not hashes:
            return
        h, doc, pos = np.concatenate(hashes), np.concatenate(ids), np.concatenate(places)
        hashes.clear(), ids.clear(), places.clear()
        order = np.lexsort((pos, doc, h))
        h, doc, pos = h[order], doc[order], pos[order]
        new = np.concatenate((np.ones(min(1, len(h)), bool), h[1:] != h[:-1]))
        again = np.bincount(np.cumsum(new) - 1)[np.cumsum(new) - 1] > 1 if len(h) else new
        spread = K.mix(doc.astype(K.U) * K.U(0xD6E8FEB86659FD93) + pos.astype(K.U)) % K.U(SALTS)
        salt = np.where(new, -1, spread.astype(np.int64)).astype(np.int32)
        yield from _emit(["anchor", "salt", "doc_id", "pos", "again"], [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.bool_()], [K.signed(h), salt, doc, pos, again])

    return run


def _verify(window: int, shingle: int):
    """Nominated windows of each text: one row per distinct window and task; later ones in the task are flagged (kind 1)."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.llm import kernels as K

        parts = [[] for _ in range(5)]
        for batch in chunks(batches):
            data, off = K.utf8(batch.column("text"))
            starts, ends, counts = K.word_spans(data, off)
            h = K.span_hashes(data, starts, ends)
            start, at, _ = _anchors(h, counts, window, shingle)
            if not len(start):
                continue
            first = np.cumsum(counts) - counts
            wanted = np.zeros(len(h), bool)
            pos = batch.column("pos")
            values, spans = pos.values.to_numpy(zero_copy_only=False), np.asarray(pos.offsets)
            n = np.diff(spans)
            wanted[values[spans[0] : spans[-1]] + np.repeat(first, n)] = True
            start = start[wanted[at]]
            row = np.repeat(np.arange(len(counts)), counts)[start]
            h2 = K.span_hashes(data, starts, ends, 1)
            for x, y in zip(parts, (K.rolling(h, window)[start], K.rolling(h2, window, 7)[start], batch.column("fresh").to_numpy(zero_copy_only=False)[row], batch.column("doc_id").to_numpy(zero_copy_only=False)[row], (start - first[row]).astype(np.int32))):
                x.append(y)
        if not parts[0]:
            return
        a, b, fresh, doc, pos = (np.concatenate(x) for x in parts)
        parts.clear()
        order = np.lexsort((pos, doc, fresh, b, a))
        a, b, fresh, doc, pos = (x[order] for x in (a, b, fresh, doc, pos))
        later = np.concatenate((np.zeros(min(1, len(a)), bool), (a[1:] == a[:-1]) & (b[1:] == b[:-1])))
        head = np.maximum.accumulate(np.where(later, 0, np.arange(len(a))))
        repeat = later & (doc == doc[head]) & (pos == pos[head]) & (fresh == fresh[head])  # a repeated row isn't earlier than itself
        a, b, fresh, doc, pos, later = (x[~repeat] for x in (a, b, fresh, doc, pos, later))
        names, kinds = ["a", "b", "fresh", "doc_id", "pos", "starts"], [pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int32(), pa.list_(pa.int32())]
        # what repeats in this task is flagged here, an array per document; what repeats inside the history needs no flag
        doc2, pos2 = doc[later & fresh], pos[later & fresh]
        order = np.argsort(doc2, kind="stable")
        doc2, pos2 = doc2[order], pos2[order]
        ids, at = np.unique(doc2, return_index=True)
        starts = pa.ListArray.from_arrays(pa.array(np.concatenate((at, [len(doc2)])), pa.int32()), pa.array(pos2, pa.int32()))
        n = len(ids)
        if n:
            yield pa.record_batch([pa.array(K.signed(K.mix(ids.astype(K.U)))), pa.array(ids), pa.array(np.ones(n, bool)), pa.array(ids), pa.array(np.full(n, -1, np.int32)), starts], schema=pa.schema(list(zip(names, kinds))))
        for x in _emit(names[:-1], kinds[:-1], [x[~later] for x in (K.signed(a), K.signed(b), fresh, doc, pos)]):
            yield pa.record_batch([*x.columns, pa.nulls(len(x), kinds[-1])], names)

    return run


def _strip(window: int):
    """Texts without the words that the given window starts cover."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.llm import kernels as K

        for batch in chunks(batches):
            data, off = K.utf8(batch.column("text"))
            starts, ends, counts = K.word_spans(data, off)
            first = np.cumsum(counts) - counts
            pos = batch.column("pos")
            spans = np.asarray(pos.offsets)
            at = pos.values.to_numpy(zero_copy_only=False)[spans[0] : spans[-1]] + np.repeat(first, np.diff(spans))
            step = np.bincount(at, minlength=len(starts) + 1)[: len(starts) + 1].astype(np.int64)
            open_ = np.cumsum(step)[: len(starts)]
            covered = open_.copy()
            covered[window:] -= open_[:-window] if len(open_) > window else 0
            gone = covered > 0
            kept = ~gone
            texts, removed, was = [], np.zeros(len(counts), np.int64), batch.column("text").to_pylist()
            raw = data.tobytes()
            for i, (f, n) in enumerate(zip(first.tolist(), counts.tolist())):
                k = np.flatnonzero(kept[f : f + n]) + f
                removed[i] = n - len(k)
                texts.append(b" ".join([raw[s:e] for s, e in zip(starts[k].tolist(), ends[k].tolist())]).decode())
            now = [b if r else a for a, b, r in zip(was, texts, removed.tolist())]
            yield pa.record_batch([batch.column("row"), pa.array(now, pa.string()), pa.array(counts), pa.array(removed), pa.array(texts, pa.string())], ["row", "text", "n_words", "n_removed", "kept_text"])

    return run


#: Columns of a run; the key of a first occurrence (salt -1) is the anchor itself, which is not stored again.
RUN = "key long, salt int, doc_id long, pos int, again boolean"


def _key():
    """Where a row of a run belongs: the first occurrence of an anchor by its hash, others by hash and salt."""
    return F.when(F.col("salt") < 0, F.col("anchor")).otherwise(F.xxhash64("anchor", "salt"))


@contextmanager
def sorted_scans(spark: SparkSession):
    """Within, plans take a bucket that is one file as sorted, as it was written; runs are then merged without another sort."""
    name = "spark.sql.legacy.bucketedTableScan.outputOrdering"
    before = spark.conf.get(name, "false")
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.set(name, before)


class FingerprintIndex:
    """Runs of anchors of all batches so far, each a bucketed table in the shared folder.

    add_batch() must be given batches in ascending order of ids; what an earlier batch
    holds counts as earlier. With a folder (root) the index also keeps the batches' texts
    and a list of its runs there, and open() of a later session goes on with it; without
    one, history is what add_batch() was given, and close() removes the runs.
    """

    def __init__(self, spark: SparkSession, bytes_in: float, window: int = WINDOW, shingle: int = SHINGLE, most_runs: int = MOST_RUNS, root: str | None = None, buckets: int | None = None):
        self.spark, self.window, self.shingle, self.most_runs, self.root = spark, window, shingle, most_runs, root
        self.buckets = buckets or partitions(spark, bytes_in)
        self.runs: list[str] = []  # names of tables
        self.paths: dict[str, str] = {}
        self.texts: list[str] = []
        self.history: DataFrame | None = None
        self.version = 0
        self.compactions = 0

    @classmethod
    def open(cls, spark: SparkSession, root: str) -> FingerprintIndex:
        """The index that a former session left in a folder."""
        last = max((r for r in spark.read.json(f"{root}/list").collect()), key=lambda r: r["version"])
        index = cls(spark, 0, last["window"], last["shingle"], last["most_runs"], root, last["buckets"])
        index.version = last["version"]
        for path in last["runs"]:
            name = "run_" + path[-32:]
            spark.sql(f"CREATE TABLE IF NOT EXISTS {name} ({RUN}) USING PARQUET CLUSTERED BY (key) SORTED BY (key) INTO {index.buckets} BUCKETS LOCATION '{path}'")
            index.runs.append(name)
            index.paths[name] = path
        index.texts = list(last["texts"])
        if index.texts:
            index.history = spark.read.schema("doc_id long, text string").parquet(*index.texts)
        return index

    def _note(self) -> None:
        """Adds the present state to the folder's list; a reader takes the latest whole entry."""
        self.version += 1
        row = [(self.version, self.window, self.shingle, self.most_runs, self.buckets, [self.paths[n] for n in self.runs], self.texts)]
        kinds = "version long, window int, shingle int, most_runs int, buckets int, runs array<string>, texts array<string>"
        self.spark.createDataFrame(row, kinds).coalesce(1).write.mode("append").json(f"{self.root}/list")

    def _sorted_run(self, keys: DataFrame) -> str:
        path = scratch(self.spark, "run") if self.root is None else f"{self.root}/{scratch(self.spark, 'run').rsplit('/', 1)[1]}"
        name = "run_" + path[-32:]
        keys.repartition(self.buckets, "key").write.bucketBy(self.buckets, "key").sortBy("key").option("path", path).option("compression", "zstd").saveAsTable(name)
        self.paths[name] = path
        return name

    def _drop(self, names: list[str]) -> None:
        for name in names:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
            remove(self.spark, self.paths.pop(name))

    def compact(self) -> None:
        """Merges all runs into one sorted run and removes them."""
        old = self.runs
        merged = self.spark.table(old[0])
        for r in old[1:]:
            merged = merged.union(self.spark.table(r))
        self.runs = [self._sorted_run(merged)]
        self.compactions += 1
        if self.root is not None:
            self._note()
        self._drop(old)

    def close(self) -> None:
        """Removes the runs of an index without a folder; one with a folder only leaves the catalog."""
        if self.root is None:
            self._drop(self.runs)
        else:
            for name in self.runs:
                self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        self.runs = []

    def nominated(self, name: str) -> DataFrame:
        """(doc_id, pos, fresh, anchor, again): anchors of the new run that occur more than once, and where they do in the older ones.

        Runs have the same buckets, so every join reads two sorted buckets side by side; semi
        joins from both sides, so occurrences are never multiplied.
        """
        run = self.spark.table(name)
        mine = run.where("salt < 0")
        n = F.count("*").over(Window.partitionBy("key"))
        out = mine.withColumn("n", n).where("n > 1 or again").select("doc_id", "pos", F.lit(True).alias("fresh"), F.col("key").alias("anchor"), F.lit(False).alias("again"))
        for r in self.runs:
            old = self.spark.table(r).where("salt < 0")
            out = out.union(mine.join(old.select("key"), "key", "left_semi").select("doc_id", "pos", F.lit(True), "key", F.lit(False)))
            out = out.union(old.join(mine.select("key"), "key", "left_semi").select("doc_id", "pos", F.lit(False), "key", "again"))
        return out

    def add_batch(self, docs: DataFrame) -> DataFrame:
        """(doc_id, pos): starts of windows of docs (doc_id, text) whose words start earlier too; adds docs to the index."""
        if self.root is not None:
            path = f"{self.root}/{scratch(self.spark, 'texts').rsplit('/', 1)[1]}"
            docs.select("doc_id", "text").write.option("compression", "zstd").parquet(path)
            self.texts.append(path)
            docs = self.spark.read.schema("doc_id long, text string").parquet(path)
        found = docs.mapInArrow(_nominate(self.window, self.shingle), "anchor long, salt int, doc_id long, pos int, again boolean")
        name = self._sorted_run(found.select(_key().alias("key"), "salt", "doc_id", "pos", "again"))
        run = self.spark.table(name)
        with sorted_scans(self.spark):
            hit = saved(self.nominated(name), "hits")
        every = hit.select("doc_id", "pos", "fresh").union(run.where("salt >= 0").select("doc_id", "pos", F.lit(True)))
        # further occurrences in the history of anchors that occur now: by their salted keys, against the sorted runs
        wanted = hit.where("again").select("anchor", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt")).select(F.xxhash64("anchor", "salt").alias("key"))
        for r in self.runs:
            every = every.union(self.spark.table(r).where("salt >= 0").join(wanted, "key", "left_semi").select("doc_id", "pos", F.lit(False)))
        with sorted_scans(self.spark):
            places = saved(every.groupBy("doc_id").agg(F.collect_set("pos").alias("pos"), F.max("fresh").alias("fresh")), "places")
        release(self.spark)
        texts = docs.join(places.where("fresh"), "doc_id")
        if self.history is not None:
            texts = texts.union(self.history.join(places.where("not fresh"), "doc_id"))
        windows = texts.select("doc_id", "text", "pos", "fresh").mapInArrow(_verify(self.window, self.shingle), "a long, b long, fresh boolean, doc_id long, pos int, starts array<int>")
        # rank, not row_number: a repeated row isn't earlier than itself
        place = F.rank().over(Window.partitionBy("a", "b").orderBy("fresh", "doc_id", "pos"))
        flagged = windows.withColumn("place", place).where("fresh and (place > 1 or starts is not null)").select("doc_id", F.coalesce("starts", F.array("pos")).alias("pos"))
        flagged = saved(flagged.groupBy("doc_id").agg(F.flatten(F.collect_list("pos")).alias("pos")), "flagged")
        self.runs.append(name)
        self.history = docs if self.history is None else self.history.union(docs)
        if self.root is not None:
            self._note()
        if len(self.runs) > self.most_runs:
            release(self.spark)
            self.compact()
            release(self.spark)
        return flagged


def substring_dedup(docs: DataFrame, bytes_in: float, batches: int = BATCHES, window: int = WINDOW) -> DataFrame:
    """docs (doc_id, any further columns) with text, n_words, n_removed and kept_text.

    text is the input's where nothing was removed, else kept_text: the kept words joined by a space.

    Removed is each word covered by a window of `window` words that also starts earlier:
    at a smaller doc_id, or the same document and an earlier start. Windows are judged on
    the input. The table goes through the index in `batches` ranges of ids, cut at
    quantiles; the result does not depend on their number. Texts are null: no words;
    fewer words than a window: kept whole. Rows that repeat a doc_id count as one place
    (neither is earlier at the same start); rows without doc_id are returned
    untouched and are not indexed. Clashing further columns keep their input values.
    """
    spark = docs.sparkSession
    narrow = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    cuts = narrow.agg(F.percentile_approx("doc_id", [i / batches for i in range(1, batches)], 1000)).first()[0] if batches > 1 else []
    cuts = sorted(set(cuts or []))
    index = FingerprintIndex(spark, bytes_in, window)
    flagged = None
    for lo, hi in zip([None, *cuts], [*cuts, None]):
        part = narrow
        if lo is not None:
            part = part.where(F.col("doc_id") > lo)
        if hi is not None:
            part = part.where(F.col("doc_id") <= hi)
        found = index.add_batch(part)
        flagged = found if flagged is None else flagged.union(found)
    index.close()
    keep = [c for c in docs.columns if c not in ("n_words", "n_removed", "kept_text")]
    row = F.struct(*[F.col(c) for c in keep if c != "text"]).alias("row")
    joined = docs.select(F.col("doc_id").cast("long").alias("id"), row, F.col("text").cast("string").alias("text")).join(flagged.withColumnRenamed("doc_id", "id"), "id", "left")
    joined = joined.select("row", "text", F.coalesce("pos", F.array().cast("array<int>")).alias("pos"))
    kind = joined.schema["row"].dataType.simpleString()
    out = joined.mapInArrow(_strip(window), f"row {kind}, text string, n_words long, n_removed long, kept_text string")
    return out.select("row.*", "text", "n_words", "n_removed", "kept_text")


def op3_substring_dedup(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text", "n_chars")
    size = docs.agg(F.sum("n_chars")).first()[0] or 0
    out = substring_dedup(docs, size)
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


SQL = """
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
s AS (SELECT doc_id, i, array_to_string(ws[i:i + 19], ' ') AS g FROM (SELECT doc_id, ws, unnest(generate_series(1, len(ws) - 19)) AS i FROM w WHERE len(ws) >= 20)),
d AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY g ORDER BY doc_id, i) AS r FROM s) WHERE r > 1),
gone AS (SELECT DISTINCT doc_id, i + j AS i FROM d, generate_series(0, 19) AS t(j)),
words AS (SELECT doc_id, unnest(ws) AS x, unnest(generate_series(1, len(ws))) AS i FROM w),
k AS (SELECT words.doc_id, string_agg(x, ' ' ORDER BY i) FILTER (gone.i IS NULL) AS kept, count(gone.i) AS n_removed
      FROM words LEFT JOIN gone USING (doc_id, i) GROUP BY 1)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM w LEFT JOIN k USING (doc_id)
"""
