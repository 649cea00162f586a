"""Language identification by interpolated Kneser-Ney character models.

Per language a model of order 5 over letters, with everything else folded into single
spaces. The tables of all languages are stored together: for each order one sorted
array of n-gram hashes with a column of log probabilities per language, and one sorted
array of context hashes with the back-off weights. A text goes to the language of
lowest cross-entropy per character; a threshold calibrated on unused training texts to a
stated rate of false rejections turns away what fits none.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.llm.common import chunks, documents, held_out

ORDER = 5
#: Bound of the training sample: about so many documents of each language, none with more characters than this.
PER_LANG, LONGEST = 600, 50_000
#: Share of texts of a known language that the rejection may lose; with fewer than 1 / FALSE_REJECTS
#: texts to calibrate on, the worst of them sets the threshold, which loses one in their number.
FALSE_REJECTS = 0.002
#: Two standard errors of an average over n symbols whose costs spread by about 2 nats, times the root of n.
SPREAD = 4.0
_BASE = np.uint64(0x9E3779B97F4A7C15)
_letters: dict[str, np.ndarray] = {}


def _is_letter(cp: np.ndarray) -> np.ndarray:
    if "table" not in _letters:
        _letters["table"] = np.array([chr(i).isalpha() for i in range(1 << 16)])
    low = cp < 1 << 16
    out = _letters["table"][np.where(low, cp, 0)]
    if not low.all():
        high = np.unique(cp[~low])
        known = np.array([chr(i).isalpha() for i in high.tolist()])
        out[~low] = known[np.searchsorted(high, cp[~low])]
    return out


def symbols(texts: list[str], order: int = ORDER) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Code points of all texts, lower-cased and folded, each behind order - 1 spaces; the row of each; letters per row."""
    low = [t.lower() for t in texts]
    sizes = np.array([len(t) for t in low], np.int64)
    cp = np.frombuffer("".join(low).encode("utf-32-le", "surrogatepass"), np.uint32)
    row = np.repeat(np.arange(len(texts)), sizes)
    letter = _is_letter(cp)
    n_letters = np.bincount(row[letter], minlength=len(texts))
    keep = letter.copy()
    keep[1:] |= letter[:-1] & (row[1:] == row[:-1])
    cp, row = np.where(letter, cp, 32)[keep], row[keep]
    size = np.bincount(row, minlength=len(texts))
    out = np.full(len(cp) + (order - 1) * len(texts), 32, np.uint32)
    out_row = np.repeat(np.arange(len(texts)), size + order - 1)
    at = np.arange(len(cp)) + (order - 1) * (row + 1)
    out[at] = cp
    return out, out_row, n_letters


def _codes(cp: np.ndarray) -> np.ndarray:
    x = cp.astype(np.uint64)
    x += np.uint64(1)
    x *= np.uint64(0xD1342543DE82EF95)
    x ^= x >> np.uint64(29)
    return x


def gram_hashes(cp: np.ndarray, k: int, at: np.ndarray | None = None) -> np.ndarray:
    """Hash of the k symbols that end at each place (all places; garbage for the first k - 1)."""
    return _hashes(_codes(cp), k, np.arange(len(cp)) if at is None else at)


def _hashes(codes: np.ndarray, k: int, at: np.ndarray) -> np.ndarray:
    h = np.zeros(len(at), np.uint64)
    for j in range(k - 1, -1, -1):
        h *= _BASE
        h += codes[np.maximum(at - j, 0)] if j else codes[at]
    return h ^ (h >> np.uint64(31))


@dataclass
class Model:
    langs: list[str]
    order: int = ORDER
    grams: list = field(default_factory=list)  # per order: sorted hashes
    logp: list = field(default_factory=list)  # per order: [n, languages]
    contexts: list = field(default_factory=list)
    logw: list = field(default_factory=list)
    floor: float = 0.0
    limit: np.ndarray | None = None  # rejection: intercept per language
    sharp: float = 50.0
    first: dict = field(default_factory=dict)

    def __getstate__(self):
        return {**self.__dict__, "first": {}}

    @staticmethod
    def _find(keys: np.ndarray, h: np.ndarray, first: np.ndarray | None = None) -> np.ndarray:
        """Place of each hash in a sorted array, or -1; first: where the keys of each value of the top bits begin."""
        if not len(keys):
            return np.full(len(h), -1)
        if first is None:
            at = np.searchsorted(keys, h)
        else:
            shift = np.uint64(64 - (len(first).bit_length() - 1))
            at = first[(h >> shift).astype(np.int64)].astype(np.int64)
            small = np.flatnonzero(keys[np.minimum(at, len(keys) - 1)] < h)
            while len(small):
                at[small] += 1
                small = small[at[small] < len(keys)]
                small = small[keys[at[small]] < h[small]]
        at[at >= len(keys)] = 0
        return np.where(keys[at] == h, at, -1)

    def index(self) -> None:
        """Directories over the top bits of the hash arrays, about two values for a key."""
        for keys in (self.grams, self.contexts):
            for k in keys:
                bits = max(4, int(len(k)).bit_length() + 1)
                self.first[id(k)] = np.searchsorted(k, np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits)).astype(np.int32)

    def log_probs(self, codes: np.ndarray, at: np.ndarray) -> np.ndarray:
        """log p of the symbols at these places under each language, [places, languages]."""
        out, todo = None, np.arange(len(at))
        for k in range(self.order, 0, -1):
            keys = self.grams[k - 1]
            found = self._find(keys, _hashes(codes, k, at[todo]), self.first.get(id(keys)))
            hit = found >= 0
            if out is None:
                out = self.logp[k - 1][np.maximum(found, 0)]
                out[~hit] = 0
            else:
                out[todo[hit]] += self.logp[k - 1][found[hit]]
            todo = todo[~hit]
            if not len(todo):
                return out
            keys = self.contexts[k - 1]
            context = np.zeros(len(todo), np.int64) if k == 1 else self._find(keys, _hashes(codes, k - 1, at[todo] - 1), self.first.get(id(keys)))
            known = context >= 0
            out[todo[known]] += self.logw[k - 1][context[known]]
        out[todo] += self.floor
        return out

    def entropies(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Cross-entropy per symbol [texts, languages], symbols and letters per text."""
        if not self.first:
            self.index()
        cp, row, letters = symbols(texts, self.order)
        total = np.zeros((len(texts), len(self.langs)))
        if not len(cp):
            return total, np.zeros(len(texts), np.int64), letters
        size = np.bincount(row, minlength=len(texts))
        skip = np.zeros(len(cp), bool)
        head = np.cumsum(size) - size
        for j in range(self.order - 1):
            skip[head + j] = True
        at = np.flatnonzero(~skip)
        n = size - (self.order - 1)
        codes = _codes(cp)
        for i in range(0, len(at), 1 << 18):
            part = at[i : i + (1 << 18)]
            own = row[part]
            cut = np.concatenate(([0], np.flatnonzero(own[1:] != own[:-1]) + 1))
            total[own[cut]] += np.add.reduceat(self.log_probs(codes, part), cut, axis=0, dtype=np.float64)
        return -total / np.maximum(n, 1)[:, None], n, letters

    def predict(self, texts: list[str]):
        """(language, score, cross-entropy, rejected) for each text."""
        if not self.langs:
            return ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts)), np.ones(len(texts), bool)
        h, n, letters = self.entropies(texts)
        best = h.argmin(axis=1)
        least = h[np.arange(len(texts)), best]
        gap = (h - least[:, None]) * np.minimum(n, self.sharp)[:, None]
        score = 1 / np.exp(-np.minimum(gap, 700)).sum(axis=1)
        none = letters == 0
        rejected = none | (least > self.limit[best] + SPREAD / np.sqrt(np.maximum(n, 1)))
        return [("und" if z else self.langs[b]) for z, b in zip(none, best)], np.where(none, 0, score), np.where(none, 0, least), rejected


def train(samples: dict[str, list[str]], order: int = ORDER) -> Model:
    """A model from texts per language; every fifth text calibrates the rejection instead."""
    langs = sorted(x for x, texts in samples.items() if any(texts))
    m = Model(langs, order)
    if not langs:
        return m
    held = {x: samples[x][::5] if len(samples[x]) >= 5 else samples[x] for x in langs}
    kept = {x: [t for i, t in enumerate(samples[x]) if i % 5 or len(samples[x]) < 5] for x in langs}
    raw = []
    for x in langs:
        cp, row, _ = symbols(kept[x], order)
        first = np.concatenate(([True], row[1:] != row[:-1]))
        at = np.flatnonzero(np.arange(len(cp)) - np.flatnonzero(first)[row] >= order - 1)
        h = [np.zeros(len(cp), np.uint64), *(gram_hashes(cp, k) for k in range(1, order + 1))]
        per = []
        for k in range(1, order + 1):
            g, where, count = np.unique(h[k][at], return_index=True, return_counts=True)
            where = at[where]
            per.append([g, count, h[k - 1][where], h[k - 1][where - 1] if k > 1 else np.zeros(len(g), np.uint64)])  # gram, count, suffix, context
        for k in range(order - 1, 0, -1):  # continuation counts: distinct symbols in front
            suffix, n = np.unique(per[k][2], return_counts=True)
            place = Model._find(suffix, per[k - 1][0])
            per[k - 1][1] = np.where(place >= 0, n[place], 1)
        raw.append(per)
    symbols_seen = len(np.unique(np.concatenate([p[0][0] for p in raw]))) + 1
    m.floor = float(-np.log(symbols_seen))
    below, below_keys = np.full((1, len(langs)), 1 / symbols_seen), None
    for k in range(1, order + 1):
        keys, index = np.unique(np.concatenate([p[k - 1][0] for p in raw]), return_index=True)
        suffix = np.concatenate([p[k - 1][2] for p in raw])[index]
        context = np.concatenate([p[k - 1][3] for p in raw])[index]
        ckeys = np.unique(context)
        weight, extra = np.ones((len(ckeys), len(langs))), np.zeros((len(keys), len(langs)))
        for j, p in enumerate(raw):
            g, count, _, c = p[k - 1]
            n1, n2 = np.count_nonzero(count == 1), np.count_nonzero(count == 2)
            d = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
            where = np.searchsorted(ckeys, c)
            total = np.bincount(where, count, len(ckeys))
            kinds = np.bincount(where, minlength=len(ckeys))
            seen = total > 0
            weight[seen, j] = d * kinds[seen] / total[seen]
            extra[np.searchsorted(keys, g), j] = (count - d) / total[where]
        low = below[np.zeros(len(keys), int) if k == 1 else np.searchsorted(below_keys, suffix)]
        prob = extra + weight[np.searchsorted(ckeys, context)] * low
        m.grams.append(keys), m.logp.append(np.log(prob).astype(np.float32))
        m.contexts.append(ckeys), m.logw.append(np.log(weight).astype(np.float32))
        below, below_keys = prob, keys
    # a text departs by so much from the middle of its language; the departures of all languages give one threshold
    m.limit, departs = np.zeros(len(langs)), []
    for j, x in enumerate(langs):
        h, n, letters = m.entropies(held[x])
        h, n = h[letters > 0, j], n[letters > 0]
        if len(h):
            m.limit[j] = np.median(h)
            departs.append(h - m.limit[j] - SPREAD / np.sqrt(n))
    if departs:
        departs = np.sort(np.concatenate(departs))
        m.limit += departs[min(len(departs), int(np.ceil((len(departs) + 1) * (1 - FALSE_REJECTS)))) - 1]
    return m


def fit(docs: DataFrame, per_lang: int = PER_LANG) -> Model:
    """Learns from rows of docs (doc_id, text, lang) that aren't held out and have a lang.

    The sample is bounded: about per_lang documents of a language, chosen by a hash of the id
    among those of at most LONGEST characters.
    """
    known = docs.where("lang is not null").where(F.length("text") <= LONGEST).where(~held_out())
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return train({})
    share = F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, per_lang / n))])
    sample = known.where(F.pmod(F.xxhash64("doc_id", F.lit("language")), F.lit(1_000_000)) < share[F.col("lang")] * 1_000_000)
    texts: dict[str, list[str]] = {}
    for r in sample.select("doc_id", "lang", "text").orderBy("doc_id").toArrow().to_pylist():
        texts.setdefault(r["lang"], []).append(r["text"])
    return train(texts)


def _label(shared):
    def run(batches):
        import pyarrow as pa

        model = shared.value
        for batch in chunks(batches, most=1 << 20):
            lang, score, entropy, rejected = model.predict([x or "" for x in batch.column("text").to_pylist()])
            yield pa.record_batch([batch.column("row"), pa.array(lang, pa.string()), pa.array(score), pa.array(entropy), pa.array(rejected)], ["row", "lang_pred", "score", "entropy", "rejected"])

    return run


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """docs with lang_pred, score, entropy (nats per symbol) and rejected; only the text is looked at.

    A null text or one without letters is `und`, score 0, rejected; so is every text if the
    model knows no language. Input columns with those four names are replaced.
    """
    keep = [c for c in docs.columns if c not in ("lang_pred", "score", "entropy", "rejected")]
    rows = docs.select(F.struct(*keep).alias("row"), F.col("text").cast("string").alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    out = rows.mapInArrow(_label(shared), f"row {rows.schema['row'].dataType.simpleString()}, lang_pred string, score double, entropy double, rejected boolean")
    return out.select("row.*", "lang_pred", "score", "entropy", "rejected")


def op2_language_id(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return identify(docs.select("doc_id", "text"), fit(docs.select("doc_id", "text", "lang"))).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "entropy", "rejected")
