"""Document fingerprints by one-permutation MinHash; DataFrame operations only.

Shingles of five words are hashed once. The top bits of a hash choose one of 128 bins,
each bin keeps its least hash. An empty bin takes the value of the non-empty bin that
comes first in the bin's own random order (optimal densification). Of every value the
low 8 bits are packed; likeness is the share of equal codes, corrected for codes that
agree by chance.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tailsieve.llm.common import WORD, documents, partitions

SHINGLE, BIN_BITS, CODE_BITS = 5, 7, 8
BINS = 1 << BIN_BITS


def let(value, body):
    """body(value), with the value computed once per row."""
    return F.element_at(F.transform(F.array(value), body), 1)


def fingerprint(text, shingle: int = SHINGLE):
    """Hex string of 2 digits per bin; an empty string for a text without words."""
    words = F.transform(F.regexp_extract_all(text, F.lit(WORD), F.lit(0)), lambda w: F.xxhash64(w))

    def shingles(w):
        n = F.size(w)
        full = F.transform(F.sequence(F.lit(0), n - shingle), lambda i: F.xxhash64(*[F.get(w, i + j) for j in range(shingle)]))
        return F.when(n >= shingle, full).otherwise(F.array(F.xxhash64(w)))

    top = lambda h: F.shiftright(h, 64 - BIN_BITS)
    least = lambda s: F.filter(s, lambda h, i: (i == 0) | (top(h) != top(F.get(s, i - 1))))
    low = lambda h: h.bitwiseAND(F.lit((1 << CODE_BITS) - 1).cast("long"))

    def codes(m):
        def of(bins):
            # the order of bin j's own choice: a hash of j and the other bin
            borrowed = lambda j: F.array_min(F.transform(m, lambda h: F.struct(F.xxhash64(j, top(h)).alias("o"), low(h).alias("c"))))["c"]
            one = lambda j: let(F.array_position(bins, j).cast("int"), lambda p: F.when(p > 0, low(F.get(m, p - 1))).otherwise(borrowed(j)))
            every = F.sequence(F.lit(-BINS // 2).cast("long"), F.lit(BINS // 2 - 1).cast("long"))
            return F.array_join(F.transform(every, lambda j: F.lpad(F.hex(one(j)), CODE_BITS // 4, "0")), "")

        return let(F.transform(m, top), of)

    packed = let(words, lambda w: F.when(F.size(w) == 0, F.lit("")).otherwise(let(F.sort_array(shingles(w)), lambda s: let(least(s), codes))))
    return packed


def likeness(a, b):
    """Estimated share of common shingles: equal codes, less what chance gives. Two wordless texts are alike, one of two is not."""
    step = CODE_BITS // 4
    same = F.size(F.filter(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda j: F.substring(a, j * step + 1, F.lit(step)) == F.substring(b, j * step + 1, F.lit(step)))) / BINS
    chance = 1.0 / (1 << CODE_BITS)
    return F.when(a == b, 1.0).when((F.length(a) == 0) | (F.length(b) == 0), 0.0).otherwise(F.greatest(F.lit(0.0), (same - chance) / (1 - chance)))


def _bucket(key, bounds: list[int]):
    """Number of bounds up to the key, looked up in two steps of about the root of their number."""
    if not bounds:
        return F.lit(0)
    step = max(1, int(len(bounds) ** 0.5))
    every = F.lit(bounds)
    coarse = F.lit(bounds[::step])
    up_to = lambda a: F.size(F.filter(a, lambda b: b <= key))
    return let(up_to(coarse), lambda c: F.when(c == 0, 0).otherwise((c - 1) * step + up_to(F.slice(every, (c - 1) * step + 1, F.lit(step)))))


def with_next(docs: DataFrame, bytes_in: float, derive) -> DataFrame:
    """derive(docs (k, text, ...)) with next: the same columns of the next row by (k, text), after the last the first.

    Rows are dealt to ranges of k, cut at quantiles. Each range also gets the first row of the
    range that follows, so one shuffle of the texts is enough and no range knows another.
    """
    n = partitions(docs.sparkSession, bytes_in)
    bounds = docs.agg(F.percentile_approx("k", [i / n for i in range(1, n)], max(10_000, 4 * n))).first()[0] if n > 1 else []
    bounds = sorted(set(bounds or []))
    rows = docs.withColumn("range", _bucket(F.col("k"), bounds))
    first = docs.select("k").withColumn("range", _bucket(F.col("k"), bounds)).groupBy("range").agg(F.min("k").alias("k"))
    # one row per range: whose end it follows; before the first range comes the last
    to = F.coalesce(F.lag("range").over(Window.orderBy("range")), F.max("range").over(Window.partitionBy()))
    first = first.select("k", to.alias("range"), F.lit(1).alias("guard"))
    rows = derive(rows)
    columns = [c for c in rows.columns if c not in ("k", "range")]
    given = [c for c in docs.columns if c != "k"]
    guard = docs.join(F.broadcast(first), "k").groupBy("k", "range", "guard").agg(F.min_by(F.struct(*given), "text").alias("row"))
    guard = derive(guard.select("k", "range", "guard", *[F.col("row")[c].alias(c) for c in given]))
    both = rows.withColumn("guard", F.lit(0)).unionByName(guard)
    following = F.lead(F.struct(*columns)).over(Window.partitionBy("range").orderBy("guard", "k", "text"))
    return both.withColumn("next", following).where("guard = 0").drop("range", "guard")


def fingerprints(docs: DataFrame, bytes_in: float) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next) for each row of docs (doc_id, text).

    A null text is empty. Rows without an id come before all others; rows that repeat an id
    follow each other by text. The edited text ends in the beginning of the next document.
    """
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63)))
    rows = docs.select(key.alias("k"), F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = with_next(rows, bytes_in, lambda df: df.withColumn("fingerprint", fingerprint(F.col("text"))))
    n = F.length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), n - half), F.substring(F.col("next.text"), F.lit(1), half))
    out = rows.withColumn("n_chars", n.cast("long")).withColumn("edited", edited).withColumn("edited_fingerprint", fingerprint(F.col("edited")))
    return out.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "fingerprint", "edited_fingerprint", likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"), likeness(F.col("fingerprint"), F.col("next.fingerprint")).alias("near_next"))


def op6_minhash(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return fingerprints(docs, docs.agg(F.sum("n_chars")).first()[0] or 0)
