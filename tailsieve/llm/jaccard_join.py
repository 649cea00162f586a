"""N-gram Jaccard join by vertical partitioning.

The global order of n-grams is by frequency, then by 64-bit hash. It is cut into
fragments twice. To find candidates, ranges of hashes are the fragments: each counts
for its part of every set the n-grams that other sets have too, and the partial counts
are summed per document. A set can only be linked if at least num / den of its n-grams
are shared; the few sets left are ordered by frequency, and two that are linked have an
n-gram in common among the rarest ones (n less the least overlap, plus one). To verify,
the overlaps of the sets of one block of candidates are counted fragment by fragment
and summed per pair, which decides the link exactly.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tailsieve.llm.common import chunks, documents, partitions, release, saved, trim
from tailsieve.llm.graph import components

#: Documents per side of one verification task.
TILE = 2000
#: N-grams of the global order counted at a time in a verification task.
FRAGMENT = 1 << 16
#: N-grams of a fragment of the candidate search, about; the number of fragments grows with the input.
RANGE = 2 << 20
#: N-grams, and documents, that a map task resolves among themselves before it sends them out.
SLICE, SLICE_DOCS = 2 << 20, 1 << 16

FIELDS = {"kind": "int", "key": "long", "key2": "long", "doc": "long", "n": "long", "at": "binary", "len": "binary", "low": "binary"}
SCHEMA = ", ".join(f"{k} {v}" for k, v in FIELDS.items())


def _sets(batch, k: int):
    """For each row its sorted n-gram hashes (empty without words)."""
    import numpy as np

    from tailsieve.llm import kernels as K

    data, off = K.utf8(batch.column("text"))
    data = K.lower_ascii(data)
    starts, ends, counts = K.word_spans(data, off)
    h = K.span_hashes(data, starts, ends)
    roll, at = K.rolling(h, k), 0
    for n in counts.tolist():
        if n >= k:
            x = np.sort(roll[at : at + n - k + 1])
            yield x[np.concatenate(([True], x[1:] != x[:-1]))]
        elif n:
            yield K.rolling(h[at : at + n], n, salt=1 << 20)
        else:
            yield np.zeros(0, K.U)
        at += n


def _table(kind: int, **columns):
    """A batch of the rows that the candidate search passes around; absent columns are null."""
    import pyarrow as pa

    types = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    size = len(next(iter(columns.values())))
    columns["kind"] = [kind] * size
    return pa.record_batch([pa.array(columns[c], types[t]) if c in columns else pa.nulls(size, types[t]) for c, t in FIELDS.items()], list(FIELDS))


def _slice(sets: list, docs: list, name: int, fragments: int):
    """Rows of one slice: a head (kind 5: documents, sizes, n-grams shared inside) and a part for each fragment (kind 1).

    A part has the low halves of the hashes that occur once in the slice, by document
    (`at` and `len`: places of documents and their numbers of hashes; `low`); those that
    occur more often follow once, without a document.
    """
    import numpy as np

    from tailsieve.llm import kernels as K

    sizes = np.array([len(x) for x in sets], np.int64)
    h, row = np.concatenate(sets), np.repeat(np.arange(len(sets), dtype=np.uint16), sizes)
    order = np.argsort(h)
    equal = h[order[1:]] == h[order[:-1]]
    again = np.concatenate(([False], equal))
    many = again.copy()
    many[:-1] |= equal
    inside = np.bincount(row[order[many]], minlength=len(sets))
    yield _table(5, key=[name], key2=[name % fragments], at=[np.array(docs, np.int64).tobytes()], len=[sizes.tobytes()], low=[inside.tobytes()])
    once = np.ones(len(h), bool)
    once[order[many]] = False
    repeated = h[order[many & ~again]]
    bucket = lambda x: ((x >> K.U(32)) * K.U(fragments) >> K.U(32)).astype(np.uint16 if fragments <= 1 << 16 else np.int64)
    h, row = h[once], row[once]
    part = bucket(h)
    order = np.argsort(part, kind="stable")
    low, row, part = h[order].astype(np.uint32), row[order], part[order]
    runs = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (part[1:] != part[:-1]))) if len(row) else np.zeros(0, bool))
    length = np.diff(np.append(runs, len(row))).astype(np.uint32)
    place, owner = row[runs], part[runs]
    extra, extra_part = repeated.astype(np.uint32), bucket(repeated)
    used = np.union1d(owner, extra_part)
    cut = lambda of: zip(np.searchsorted(of, used), np.searchsorted(of, used, "right"))
    at = [place[a:b].tobytes() for a, b in cut(owner)]
    lens = [length[a:b].tobytes() for a, b in cut(owner)]
    lows = [low[a:b].tobytes() + extra[c:d].tobytes() for (a, b), (c, d) in zip(cut(part), cut(extra_part))]
    yield _table(1, key=[name] * len(used), key2=used.astype(np.int64), at=at, len=lens, low=lows)


def _sketch(k: int, fragments: int):
    """Documents with their sets' fingerprints, and the n-grams of each set, equal sets of a task once."""

    def run(batches):
        import numpy as np
        from pyspark import TaskContext

        from tailsieve.llm import kernels as K

        name = TaskContext.get().partitionId() << 24
        classes: dict[tuple, int] = {}
        sets, docs, held = [], [], 0
        for batch in chunks(batches):
            rows = []
            for doc, s in zip(batch.column("doc_id").to_pylist(), _sets(batch, k)):
                spread = K.mix(s ^ K.U(0x2545F4914F6CDD1D))
                n = len(s)
                fp = int(np.add.reduce(spread, dtype=K.U).astype(np.int64))
                fp2 = int(np.add.reduce(K.mix(spread), dtype=K.U).astype(np.int64)) if n else doc or 0
                rows.append((doc, n, fp, fp2))
                if not n or doc is None or (fp, fp2) in classes:
                    continue
                classes[fp, fp2] = doc
                sets.append(s), docs.append(doc)
                held += n
                if held >= SLICE or len(docs) == SLICE_DOCS:
                    yield from _slice(sets, docs, name, fragments)
                    sets, docs, held, name = [], [], 0, name + 1
            known = [r for r in rows if r[0] is not None]
            # kind 2: a document with its set; kind 4: a row without an id
            if known:
                doc, n, fp, fp2 = (list(x) for x in zip(*known))
                yield _table(2, key=fp, key2=fp2, doc=doc, n=n)
            if lone := [r[1] for r in rows if r[0] is None]:
                yield _table(4, key2=list(range(len(lone))), n=lone)
        if sets:
            yield from _slice(sets, docs, name, fragments)

    return run


def _shared(batches):
    """Kind 1 rows sorted by fragment become kind 6: for each slice and document the n-grams that others have too."""
    import numpy as np
    import pyarrow as pa

    def solve(rows):
        low = [np.frombuffer(r["low"], np.uint32) for r in rows]
        both = np.sort(np.concatenate(low))
        many = np.unique(both[1:][both[1:] == both[:-1]])
        counts = []
        for r, x in zip(rows, low):
            length = np.frombuffer(r["len"], np.uint32).astype(np.int64)
            x = x[: length.sum()]
            hit = np.zeros(len(x) + 1, np.int64)
            if len(many):
                at = np.minimum(np.searchsorted(many, x), len(many) - 1)
                np.cumsum(many[at] == x, out=hit[1:])
            end = np.cumsum(length)
            counts.append((hit[end] - hit[end - length]).astype(np.uint32).tobytes())
        return _table(6, key=[r["key"] for r in rows], at=[r["at"] for r in rows], len=counts)

    now, rows = None, []
    for batch in batches:
        kind = batch.column("kind").to_numpy()
        other = kind != 1
        if other.any():
            yield batch.filter(pa.array(other))
        for r in batch.filter(pa.array(~other)).select(["key", "key2", "at", "len", "low"]).to_pylist():
            if r["key2"] != now:
                if rows:
                    yield solve(rows)
                now, rows = r["key2"], []
            rows.append(r)
    if rows:
        yield solve(rows)
    rows.clear()
    trim()


def _survivors(num: int, den: int):
    """Rows of slices (kinds 5 and 6, sorted by slice): documents with enough n-grams that other sets have too."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        def solve(doc, n, count):
            some = count * den >= num * n
            return pa.record_batch([pa.array(doc[some])], ["doc_id"])

        now = doc = n = count = None
        for batch in batches:
            for kind, key, at, length, low in zip(*(batch.column(c).to_pylist() for c in ("kind", "key", "at", "len", "low"))):
                if key != now:
                    if now is not None:
                        yield solve(doc, n, count)
                    now, doc, n, count = key, *(np.frombuffer(x, np.int64) for x in (at, length, low))
                    count = count.copy()
                else:
                    count[np.frombuffer(at, np.uint16)] += np.frombuffer(length, np.uint32)
        if now is not None:
            yield solve(doc, n, count)

    return run


def _grams(k: int):
    """(doc_id, n, gram) for each n-gram of each set."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from tailsieve.llm import kernels as K

        for batch in chunks(batches):
            sets = list(_sets(batch, k))
            n = np.array([len(s) for s in sets], np.int64)
            doc = np.repeat(batch.column("doc_id").to_numpy(zero_copy_only=False), n)
            gram, size = K.signed(np.concatenate(sets)), np.repeat(n, n)
            for at in range(0, len(gram), 100_000):
                yield pa.record_batch([pa.array(x[at : at + 100_000]) for x in (doc, size, gram)], ["doc_id", "n", "gram"])

    return run


def _blobs(k: int):
    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in chunks(batches):
            sets = [s.tobytes() for s in _sets(batch, k)]
            n = np.array([len(s) // 8 for s in sets], np.int64)
            keep = [i for i, s in enumerate(batch.schema.names) if s != "text"]
            yield pa.record_batch([*(batch.column(i) for i in keep), pa.array(n), pa.array(sets, pa.binary())], [*(batch.schema.names[i] for i in keep), "n", "set"])

    return run


def _links(sets: list, sizes, left, right, num: int, den: int):
    """Groups of linked rows: a label for each, the least row that links reach inside this task."""
    import numpy as np

    g = len(sets)
    tokens = np.concatenate(sets)
    row = np.repeat(np.arange(g), sizes)
    order = np.argsort(tokens, kind="stable")
    tokens, row = tokens[order], row[order]
    new = np.concatenate(([True], tokens[1:] != tokens[:-1]))
    gram = np.cumsum(new) - 1
    shared = np.bincount(gram) > 1
    keep = shared[gram]
    gram, row = (np.cumsum(shared) - 1)[gram[keep]], row[keep]
    both = np.zeros(g * g, np.float32)
    df = np.bincount(gram) if len(gram) else np.zeros(0, np.int64)
    first = np.cumsum(df) - df
    # partial overlaps, fragment by fragment of the global order, summed per pair: frequent
    # n-grams by a matrix product, the others pair by pair
    for f in range(0, len(df), FRAGMENT):
        part = np.arange(f, min(f + FRAGMENT, len(df)))
        for d in np.unique(df[part]).tolist():
            some = part[df[part] == d]
            if d > max(8, g // 10):
                break
            i, j = np.triu_indices(d, 1)
            for at in range(0, len(some), step := max(1, (1 << 20) // len(i))):
                rows = row[first[some[at : at + step], None] + np.arange(d)]
                np.add.at(both, (rows[:, i] * g + rows[:, j]).ravel(), 1)
        often = part[df[part] > max(8, g // 10)]
        for at in range(0, len(often), 2048):
            some = often[at : at + 2048]
            x = np.zeros((g, len(some)), np.float32)
            n = df[some]
            place = np.repeat(first[some] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            x[row[place], np.repeat(np.arange(len(some)), n)] = 1
            both.reshape(g, g)[:] += np.triu(x @ x.T, 1)
    both = both.reshape(g, g)
    both = both + both.T
    total = sizes[:, None] + sizes[None, :]
    link = both.astype(np.int64) * (den + num) >= num * total
    link &= (left[:, None] & right[None, :]) | (right[:, None] & left[None, :])
    np.fill_diagonal(link, True)
    label = np.full(g, -1)
    for i in range(g):
        if label[i] < 0:
            seen = np.zeros(g, bool)
            edge = np.zeros(g, bool)
            edge[i] = seen[i] = True
            while edge.any():
                edge = link[edge].any(axis=0) & ~seen
                seen |= edge
            label[seen] = i
    return label


def _verify(num: int, den: int):
    """Rows arrive sorted by (block, ti, tj); each such run is one task's matrix."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        def solve(rows):
            rows.sort()
            docs = np.array([r[0] for r in rows], np.int64)
            sets = [np.frombuffer(r[3], np.uint64) for r in rows]
            sizes = np.array([r[2] for r in rows], np.int64)
            a, b = np.array([r[1] & 1 for r in rows], bool), np.array([r[1] & 2 for r in rows], bool)
            label = _links(sets, sizes, a, b, num, den)
            at = np.flatnonzero(label != np.arange(len(rows)))
            return pa.record_batch([pa.array(docs[at]), pa.array(docs[label[at]])], ["u", "v"])

        now, rows = None, []
        for batch in batches:
            for key, *row in zip(zip(*(batch.column(c).to_pylist() for c in ("block", "ti", "tj"))), *(batch.column(c).to_pylist() for c in ("doc_id", "side", "n", "set"))):
                if key != now:
                    if len(rows) > 1:
                        yield solve(rows)
                    now, rows = key, []
                rows.append(tuple(row))
        if len(rows) > 1:
            yield solve(rows)
        rows.clear()
        trim()

    return run


def _texts(docs: DataFrame, some: DataFrame) -> DataFrame:
    """The documents with ids in some (saved); 20 MB of ids at most are broadcast, beyond, both sides are shuffled."""
    return docs.join(F.broadcast(some) if some.count() <= 1_000_000 else some, "doc_id")


def jaccard_components(docs: DataFrame, k: int = 3, num: int = 90, den: int = 100) -> DataFrame:
    """(doc_id, n_shingles, component_id) for each row of docs (doc_id, text).

    The set of a text: its distinct k-word shingles over lower-cased A-Z; with fewer
    words the whole sequence; a null or wordless text has none and links with nothing.
    Two sets link when den * intersection >= num * union. Equal sets are one class and
    only its smallest id is compared; hot classes and hot fragments shrink to one row
    per map task before any shuffle. A repeated id is one node and every row of it is
    returned; a null id is never linked (component_id null). Further columns are ignored.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    chars = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    fragments = int(chars // 6 // RANGE + 1)
    rows = docs.mapInArrow(_sketch(k, fragments), SCHEMA)
    dealt = F.when(F.col("kind") == 2, F.pmod(F.xxhash64("doc"), F.lit(1 << 20))).otherwise(F.col("key2"))
    rows = rows.repartition(partitions(spark, chars / 6 * 4.5), dealt).sortWithinPartitions("kind", "key2")
    made = saved(rows.mapInArrow(_shared, SCHEMA), "sketch", by=["kind"])
    release(spark)
    # the least id stands for all documents with its set
    class_of = made.where("kind = 2 and n > 0").groupBy("key", "key2").agg(F.min("doc").alias("m"))
    member = made.where("kind = 2").select("doc", "n", "key", "key2").join(class_of, ["key", "key2"], "left").select("doc", "n", F.coalesce("m", "doc").alias("rep"))
    member = saved(member, "member")
    by_slice = made.where("kind in (5, 6)").select("kind", "key", "at", "len", "low").repartition("key").sortWithinPartitions("key", "kind")
    alive = by_slice.mapInArrow(_survivors(num, den), "doc_id long")
    # a task's own representative of a set that has a smaller id elsewhere leads to that one
    alive = saved(alive.join(member, F.col("doc_id") == F.col("doc")).select(F.col("rep").alias("doc_id")).distinct(), "alive")
    grams = _texts(docs, alive).mapInArrow(_grams(k), "doc_id long, n long, gram long")
    grams = saved(grams, "grams")
    often = grams.groupBy("gram").agg(F.count("*").alias("df")).where("df > 1")
    least = F.ceil(F.col("n") * num / den).cast("long")
    # n-grams of one set only come first in the order: they shorten what is left of the prefix
    shared = grams.join(often, "gram")
    # (rows that repeat an id and a size share a partition, which only makes the prefix longer)
    place = F.row_number().over(Window.partitionBy("doc_id", "n").orderBy("df", "gram"))
    alone = F.col("n") - F.count("*").over(Window.partitionBy("doc_id", "n"))
    prefix = shared.select("doc_id", "gram", (place + alone).alias("place"), least.alias("least"), "n").where("place <= n - least + 1")
    prefix = saved(prefix.select("doc_id", "gram"), "prefix")
    star = prefix.groupBy("gram").agg(F.min("doc_id").alias("m"), F.count("*").alias("c")).where("c > 1")
    block = components(prefix.join(star, "gram").select(F.col("doc_id").alias("u"), F.col("m").alias("v")))
    inside = block.select("comp", F.col("id").alias("doc_id"))
    size = inside.groupBy("comp").agg(F.count("*").alias("b")).where("b > 1")
    inside = saved(inside.join(size, "comp").select("doc_id", F.xxhash64("comp").alias("block"), F.ceil(F.col("b") / TILE).cast("int").alias("tiles")), "blocks")
    text = _texts(docs, inside)
    sets = text.mapInArrow(_blobs(k), "doc_id long, block long, tiles int, n long, set binary")
    t = F.pmod(F.xxhash64("doc_id"), F.col("tiles")).cast("int")
    tiled = sets.withColumn("t", t).withColumn("o", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    tiled = tiled.select("block", F.least("t", "o").alias("ti"), F.greatest("t", "o").alias("tj"), "doc_id", F.expr("if(t = o, 3, if(t < o, 1, 2))").alias("side"), "n", "set")
    tiled = tiled.repartition("block", "ti", "tj").sortWithinPartitions("block", "ti", "tj")
    linked = components(tiled.mapInArrow(_verify(num, den), "u long, v long"))
    out = member.join(linked, member["rep"] == linked["id"], "left").select(F.col("doc").alias("doc_id"), F.col("n").alias("n_shingles"), F.coalesce("comp", "rep").alias("component_id"))
    lone = made.where("kind = 4").select(F.lit(None).cast("long"), "n", F.lit(None).cast("long"))
    return out.union(lone)


def op8_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return jaccard_components(documents(spark, sf_dir))


#: DuckDB: shared shingles give the overlaps, a recursive walk the components.
SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(ws) < 3 THEN array_to_string(ws, ' ') ELSE array_to_string(ws[i:i + 2], ' ') END AS g
  FROM (SELECT doc_id, ws, unnest(generate_series(1, greatest(len(ws) - 2, 1))) AS i FROM w WHERE len(ws) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT u, v FROM p JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * c >= 90 * (x.n + y.n - c)),
r(doc_id, reach) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, l.v FROM r JOIN l ON l.u = r.reach)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT doc_id, min(reach) AS c FROM r GROUP BY doc_id) m USING (doc_id)
"""
