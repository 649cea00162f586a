"""Toxicity by multiple-instance learning.

Labels belong to documents, toxicity to sentences. A sentence with telling features
gets a logistic probability; a document's score is the noisy-or of its sentences and a
small leak. The weights are trained through the noisy-or from document labels alone,
so the sentence probabilities locate what offends. Features are words and the first
bytes of words; those are kept whose share of toxic documents chance can't explain.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.llm.common import chunks, documents, held_out, saved

#: Bound of the training sample: about so many labelled documents of either label.
PER_LABEL = 4000
PREFIXES = (4, 5, 6, 7, 8, 10)
#: Fewest toxic documents of a kept feature, and its least share of them; the sample bounds the number of features.
LEAST_TOXIC, LEAST_SHARE = 3, 0.4
#: Weight decay and steps of the training.
RIDGE, ROUNDS = 0.05, 300
LEVEL = 0.7


def tokens(array):
    """Word starts and ends (bytes), their rows, the sentence of each (running number), sentence bounds (bytes), lowered bytes."""
    from tailsieve.llm import kernels as K

    import pyarrow as pa
    import pyarrow.compute as pc

    array = array.cast(pa.large_string()).fill_null("")
    lowered = pc.utf8_lower(array)  # where lower case has another length, only A-Z is lowered: byte places stay those of the text
    data, off = K.utf8(pc.if_else(pc.equal(pc.binary_length(lowered), pc.binary_length(array)), lowered, array))
    low = K.lower_ascii(data)
    inside = ((low >= 97) & (low <= 122)) | (low >= 128)
    stop = (low == 46) | (low == 33) | (low == 63) | (low == 10)
    first, last = inside.copy(), inside.copy()
    if len(low):
        first[1:] &= ~inside[:-1]
        last[:-1] &= ~inside[1:]
        full = off[:-1] < off[1:]
        head, tail = off[:-1][full], off[1:][full] - 1
        first[head], last[tail] = inside[head], inside[tail]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    bounds = np.unique(np.concatenate((off, np.flatnonzero(stop) + 1)))
    sentence = np.searchsorted(bounds, starts, side="right") - 1
    row = np.searchsorted(off, starts, side="right") - 1
    return low, off, starts, ends, row, sentence, bounds


def features(low, starts, ends):
    """Yields (places of words, feature hashes): whole words, then prefixes of longer words."""
    from tailsieve.llm import kernels as K

    yield np.arange(len(starts)), K.span_hashes(low, starts, ends)
    for k in PREFIXES:
        at = np.flatnonzero(ends - starts > k)
        yield at, K.mix(K.span_hashes(low, starts[at], starts[at] + k) ^ K.U(k))


@dataclass
class Model:
    keys: np.ndarray  # sorted feature hashes
    weights: np.ndarray
    bias: float
    leak: float

    def hits(self, low, starts, ends):
        """Word places and feature numbers of known features."""
        places, found = [], []
        for at, h in features(low, starts, ends):
            if not len(self.keys):
                break
            i = np.searchsorted(self.keys, h)
            i[i == len(self.keys)] = 0
            ok = self.keys[i] == h
            places.append(at[ok]), found.append(i[ok])
        empty = np.zeros(0, np.int64)
        return (np.concatenate(places), np.concatenate(found)) if places else (empty, empty)


def _count(batches):
    """Documents and toxic documents per feature, summed in the task."""
    import pyarrow as pa

    from tailsieve.llm import kernels as K

    for batch in chunks(batches):
        low, off, starts, ends, row, _, _ = tokens(batch.column("text"))
        toxic = batch.column("toxic").to_numpy(zero_copy_only=False).astype(bool)
        h, r = zip(*((h, row[at]) for at, h in features(low, starts, ends)))
        h, r = np.concatenate(h), np.concatenate(r)
        order = np.lexsort((r, h))
        h, r = h[order], r[order]
        new = np.concatenate((np.ones(min(1, len(h)), bool), (h[1:] != h[:-1]) | (r[1:] != r[:-1])))
        h, hot = h[new], toxic[r[new]]
        key, at = np.unique(h, return_inverse=True)
        df = np.bincount(at, minlength=len(key))
        dp = np.bincount(at[hot], minlength=len(key))
        yield pa.record_batch([pa.array(K.signed(key)), pa.array(df.astype(np.int64)), pa.array(dp.astype(np.int64))], ["key", "df", "dp"])


def _bags(shared):
    """Per training document: its sentences with features, as (sentence number, feature) pairs."""

    def run(batches):
        import pyarrow as pa

        model = shared.value
        for batch in chunks(batches):
            low, off, starts, ends, row, sentence, _ = tokens(batch.column("text"))
            at, f = model.hits(low, starts, ends)
            order = np.lexsort((f, sentence[at], row[at]))
            at, f = at[order], f[order]
            n = np.bincount(row[at], minlength=len(batch))
            cut = pa.array(np.concatenate(([0], np.cumsum(n))), pa.int32())
            yield pa.record_batch([batch.column("doc_id"), batch.column("toxic"), pa.ListArray.from_arrays(cut, pa.array(sentence[at])), pa.ListArray.from_arrays(cut, pa.array(f.astype(np.int64)))], ["doc_id", "toxic", "s", "f"])

    return run


def likelihood(x, leak: float, bag, feature, sentence, label):
    """Log-likelihood of the documents' labels and its gradient; x holds the weights, then the bias.

    feature[i] occurs in sentence[i] (once each); bag[j] is the document of sentence j.
    """
    z = np.clip(x[-1] + np.bincount(sentence, x[feature], len(bag)), -30, 30)
    p = 1 / (1 + np.exp(-z))
    none = np.log1p(-leak) + np.bincount(bag, np.log1p(-np.minimum(p, 1 - 1e-12)), len(label))
    q = np.clip(-np.expm1(none), 1e-9, 1)
    # d log-likelihood / d z of a sentence: its share of the document's explanation
    g = np.where(label[bag] == 1, (1 - q[bag]) / q[bag], -1.0) * p
    return float(np.where(label == 1, np.log(q), none).sum()), np.concatenate((np.bincount(feature, g[sentence], len(x) - 1), [g.sum()]))


def train_noisy_or(bag, feature, sentence, label, start, rounds: int = ROUNDS):
    """Weights, bias and leak that maximise the document likelihood (Adam, all data each round)."""
    label = label.astype(float)
    has = np.bincount(bag, minlength=len(label)) > 0
    leak = float(np.clip((label[~has].sum() + 0.5) / ((~has).sum() + 1), 1e-4, 0.2))
    x = np.concatenate((start, [-1.0]))
    m, v = np.zeros_like(x), np.zeros_like(x)
    for t in range(1, rounds + 1):
        _, grad = likelihood(x, leak, bag, feature, sentence, label)
        grad[:-1] -= RIDGE * x[:-1]
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        x += 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-9)
    return x[:-1], float(x[-1]), leak


def fit(docs: DataFrame, labels: DataFrame, per_label: int = PER_LABEL) -> Model:
    """Learns from docs (doc_id, text) and labels (doc_id, toxic) of ids that aren't held out.

    The sample is bounded: about per_label documents of each label, by a hash of the id;
    equal texts count once. Labels other than 0 and 1 are ignored.
    """
    spark = docs.sparkSession
    known = labels.where(~held_out()).where("toxic in (0, 1)").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    none = Model(np.zeros(0, np.uint64), np.zeros(0), -30.0, 0.05)
    if not n.get(1) or not n.get(0):
        return none
    share = F.when(F.col("toxic") == 1, min(1.0, per_label / n[1])).otherwise(min(1.0, per_label / n[0]))
    sample = known.where(F.pmod(F.xxhash64("doc_id", F.lit("toxicity")), F.lit(1_000_000)) < share * 1_000_000)
    train = docs.where("text is not null").join(F.broadcast(sample), "doc_id").select("doc_id", "text", F.col("toxic").cast("int").alias("toxic")).dropDuplicates(["text", "toxic"])
    train = saved(train, "train")
    total, hot = train.agg(F.count("*"), F.sum("toxic")).first()
    if not total or not hot or hot == total:
        return none
    base = hot / total
    counts = saved(train.mapInArrow(_count, "key long, df long, dp long").groupBy("key").agg(F.sum("df").alias("df"), F.sum("dp").alias("dp")).where(F.col("dp") >= LEAST_TOXIC), "features")
    tested = max(1, counts.count())
    share_, chance = F.col("dp") / F.col("df"), F.lit(base)
    # Chernoff bound on the chance of so many toxic documents, against 0.05 over all tests
    evidence = F.col("df") * (share_ * F.log(share_ / chance) + F.when(share_ < 1, (1 - share_) * F.log((1 - share_) / (1 - chance))).otherwise(0.0))
    kept = counts.where(share_ >= F.greatest(F.lit(LEAST_SHARE), F.lit(min(0.9, 2 * base)))).withColumn("e", evidence).where(F.col("e") > float(np.log(tested / 0.05))).select("key", "df", "dp").toArrow().to_pydict()
    keys = np.array(kept["key"], np.int64).view(np.uint64)
    order = np.argsort(keys)
    df, dp = np.array(kept["df"], float)[order], np.array(kept["dp"], float)[order]
    start = np.clip(0.3 * np.log((dp + 0.5) / (df - dp + 0.5)), -2, 2)
    model = Model(keys[order], start, -30.0, 0.05)
    bags = train.mapInArrow(_bags(spark.sparkContext.broadcast(model)), "doc_id long, toxic int, s array<long>, f array<long>").orderBy("doc_id").toArrow().to_pydict()
    doc = np.repeat(np.arange(len(bags["s"])), [len(x) for x in bags["s"]])
    flat = [np.concatenate([np.zeros(0, np.int64), *(np.asarray(x, np.int64) for x in bags[c])]) for c in ("s", "f")]
    cells = np.unique(np.stack([doc, *flat], 1), axis=0)  # document, sentence, feature
    owner, sentence = np.unique(cells[:, :2], axis=0, return_inverse=True)
    w, b, leak = train_noisy_or(owner[:, 0], cells[:, 2], sentence.ravel(), np.array(bags["toxic"]), start)
    # the sample may have another share of toxic documents than the labels; the leak is put back to it
    return Model(model.keys, w, b, min(leak, leak * (n[1] / (n[0] + n[1])) / base))


def _score(shared):
    def run(batches):
        import pyarrow as pa

        model = shared.value
        for batch in chunks(batches):
            size = len(batch)
            low, off, starts, ends, row, sentence, bounds = tokens(batch.column("text"))
            at, f = model.hits(low, starts, ends)
            s = sentence[at]
            pair = np.unique(np.stack([s, f], 1), axis=0) if len(s) else np.zeros((0, 2), np.int64)
            hit, inv = np.unique(pair[:, 0], return_inverse=True)
            p = 1 / (1 + np.exp(-np.clip(model.bias + np.bincount(inv, model.weights[pair[:, 1]], len(hit)), -30, 30))) if len(hit) else np.zeros(0)
            doc = np.searchsorted(off, bounds[hit], side="right") - 1
            none = np.log1p(-model.leak) + np.bincount(doc, np.log1p(-np.minimum(p, 1 - 1e-12)), size)
            score = np.clip(-np.expm1(none), 0, 1)
            order = np.lexsort((-hit, p, doc))
            last = np.concatenate((doc[order][1:] != doc[order][:-1], [True])) if len(doc) else np.zeros(0, bool)
            worst = order[last]
            top, a, b = np.zeros(size), np.zeros(size, np.int64), np.zeros(size, np.int64)
            top[doc[worst]] = p[worst]
            a[doc[worst]] = bounds[hit[worst]] - off[doc[worst]]
            b[doc[worst]] = bounds[np.minimum(hit[worst] + 1, len(bounds) - 1)] - off[doc[worst]]
            bad = np.bincount(doc[p >= 0.5], minlength=size)
            yield pa.record_batch([batch.column("row"), pa.array(score), pa.array((score >= LEVEL).astype(np.int32)), pa.array(bad.astype(np.int64)), pa.array(top), pa.array(a), pa.array(b)], ["row", "score", "predicted", "n_offending", "worst_score", "worst_from", "worst_to"])

    return run


def score(docs: DataFrame, model: Model) -> DataFrame:
    """docs with score, predicted (score >= 0.7), sentences at 0.5 or more, and the worst sentence's score and byte range.

    Null, empty or wordless texts get the leak alone (worst sentence 0, 0). Only the text
    is looked at. Input columns with those names are replaced.
    """
    made = ("score", "predicted", "n_offending", "worst_score", "worst_from", "worst_to")
    rows = docs.select(F.struct(*[c for c in docs.columns if c not in made]).alias("row"), F.col("text").cast("string").alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    out = rows.mapInArrow(_score(shared), f"row {rows.schema['row'].dataType.simpleString()}, score double, predicted int, n_offending long, worst_score double, worst_from long, worst_to long")
    return out.select("row.*", *made)


def op10_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic"))
    return score(docs, model).select("doc_id", held_out().alias("held_out"), "score", "predicted", "n_offending", "worst_score", "worst_from", "worst_to")
