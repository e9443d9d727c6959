"""Near-duplicate documents: BagMinHash signatures of word-shingle multisets, banded, and verified by multiset overlap.

Two texts are linked if their multisets of five-word shingles have a weighted Jaccard similarity of 0.8 or more; classes
are the connected components of the links. Steps:

1. Each distinct text is a node, whatever its rows' doc_ids; nodes are numbered. A signature of 130 components is cut into 26 bands of 5; two texts of similarity 0.8 share
   no band with probability 3e-5.
2. Of each band bucket, every member is compared with the bucket's lowest node. So a bucket costs as many comparisons as
   it has members, however large. Pairs whose signatures say that they are far below the limit (five deviations) or
   whose sizes differ too much are passed over; the others' texts are compared exactly.
3. Linked nodes take one label, and buckets that still hold several labels are searched pair by pair between labels, in
   blocks of bounded size, each pair in the first band it shares. This finds the links that don't touch a lowest node.
4. Labels are joined by the new links.

No step gathers a class or a bucket in one place, and no pairs inside a class are written.
"""

from __future__ import annotations

import hashlib
from collections import OrderedDict

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWEST, unused, written
from .tokenids import batches

BANDS, ROWS = 26, 5
LIMIT = 0.8
#: A signature's estimate of a pair at the limit has a deviation of 0.035; pairs below this are five of them away.
FAR = 0.62
#: Members of a bucket that are compared with each other at once: texts, and shingles (so that long texts don't add up).
BLOCK, BLOCK_SHINGLES = 1000, 2_000_000


def _signed(docs: DataFrame) -> DataFrame:
    """doc_id, text_key (hash of the text), weight (shingles), sketch (a byte for each component), keys (one for each band)."""

    def run(source):
        import numpy as np

        from .bagminhash import signatures
        from .words import mix, multisets, shingles, word_hashes

        for b in batches(source, 500, 1 << 20):
            texts = b.column("text").to_pylist()
            h, n = word_hashes(texts)
            doc, x = shingles(h, n)
            weight = np.bincount(doc, minlength=len(texts))
            s = mix(signatures(*multisets(doc, x), len(texts), BANDS * ROWS).view(np.uint64)).reshape(len(texts), BANDS, ROWS)
            key = np.broadcast_to(mix(np.arange(BANDS, dtype=np.uint64)), (len(texts), BANDS)).copy()
            for k in range(ROWS):
                key = mix(key ^ s[:, :, k])
            sketch = s.reshape(len(texts), -1).astype(np.uint8)
            ends = pa.array(np.arange(len(texts) + 1) * BANDS, pa.int32())
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array([hashlib.sha256((t or "").encode("utf-8", "surrogatepass")).digest()[:20] for t in texts], pa.binary()), pa.array(weight, pa.int64()), pa.array([x.tobytes() for x in sketch], pa.binary()), pa.ListArray.from_arrays(ends, pa.array(key.reshape(-1).view(np.int64)))],
                names=["doc_id", "text_key", "weight", "sketch", "keys"],
            )

    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LOWEST)).alias("doc_id"), "text")
    return rows.mapInArrow(run, "doc_id long, text_key binary, weight long, sketch binary, keys array<long>")


class Bags:
    """The shingle multisets of texts, the last used ones kept: so many texts, and so many shingles."""

    def __init__(self, keep: int = 3000, size: int = 2 * BLOCK_SHINGLES):
        self.keep, self.size, self.held, self.found = keep, size, 0, OrderedDict()

    def get(self, node: int, text: str):
        from .words import multisets, shingles, word_hashes

        if node in self.found:
            self.found.move_to_end(node)
            return self.found[node]
        _, x, count = multisets(*shingles(*word_hashes([text])))
        self.found[node] = x, count
        self.held += len(x)
        while len(self.found) > self.keep or (self.held > self.size and len(self.found) > 2):
            self.held -= len(self.found.popitem(last=False)[1][0])
        return x, count


def _near(pairs: DataFrame, nodes: DataFrame, far: float = FAR) -> DataFrame:
    """Of pairs (a, b), those that sketches and sizes don't rule out."""

    def run(source):
        import numpy as np

        for p in source:
            if not p.num_rows:
                continue
            s = [np.frombuffer(b"".join(p.column(c).to_pylist()), np.uint8).reshape(p.num_rows, -1) for c in ("sketch_a", "sketch_b")]
            w = [p.column(c).to_numpy(zero_copy_only=False) for c in ("weight_a", "weight_b")]
            ok = ((s[0] == s[1]).mean(axis=1) >= far) & (np.minimum(*w) >= LIMIT * np.maximum(*w))
            yield p.select(["a", "b"]).filter(pa.array(ok))

    side = lambda c: nodes.select(F.col("node").alias(c), F.col("sketch").alias(f"sketch_{c}"), F.col("weight").alias(f"weight_{c}"))
    return pairs.join(side("b"), "b").join(side("a"), "a").mapInArrow(run, "a long, b long")


def _verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    def run(source):
        from .bagminhash import overlap

        bags = Bags(200)
        for p in batches(source, 1000):
            a, b, ta, tb = (p.column(c).to_pylist() for c in ("a", "b", "text_a", "text_b"))
            ok = [overlap(bags.get(i, x), bags.get(j, y)) >= LIMIT for i, j, x, y in zip(a, b, ta, tb, strict=True)]
            yield p.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))

    side = lambda c: texts.select(F.col("node").alias(c), F.col("text").alias(f"text_{c}"))
    return pairs.join(side("b"), "b").join(side("a"), "a").mapInArrow(run, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """node, label for the nodes of links (a, b): label is the lowest node that is connected.

    Each round hangs every node's larger neighbours on its lowest one, then its smaller ones; the rounds grow with the
    logarithm of the longest chain. Both steps are aggregations and joins on a node, so hubs are pre-aggregated and split.
    """
    edges = written(links.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    before = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(low, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        large = written(large, "edges")
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        edges = written(small, "edges")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").bitwiseAND((1 << 40) - 1))).first()
        if now == before:
            break
        before = now
    return edges.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct())


def _between_labels(rows: DataFrame, far: float = FAR) -> DataFrame:
    """Links between labels inside buckets. rows: key, band, i, j (blocks), side (this row's block), node, label, weight, sketch, keys, text."""

    def run(source):
        import numpy as np

        from .bagminhash import overlap

        bags = Bags(2 * BLOCK)

        def links(group):
            node, label, weight = (np.array([r[c] for r in group], np.int64) for c in ("node", "label", "weight"))
            sketch = np.frombuffer(b"".join(r["sketch"] for r in group), np.uint8).reshape(len(group), -1)
            keys = np.array([r["keys"] for r in group])
            side = np.array([r["side"] for r in group])
            band, i, j = group[0]["band"], group[0]["i"], group[0]["j"]
            root = {x: x for x in label.tolist()}

            def find(x):
                while root[x] != x:
                    root[x] = root[root[x]]
                    x = root[x]
                return x

            mine, others = np.flatnonzero(side == i), np.flatnonzero(side == j)
            for p in mine:
                q = others[(others > p) if i == j else slice(None)]
                q = q[(label[q] != label[p]) & (np.minimum(weight[q], weight[p]) >= LIMIT * np.maximum(weight[q], weight[p]))]
                if not len(q):
                    continue
                share = (sketch[q] == sketch[p]).mean(axis=1)
                first = (keys[q] == keys[p]).argmax(axis=1) == band  # each pair only in the first band it shares
                q, share = q[first & (share >= far)], share[first & (share >= far)]
                for x in q[np.argsort(-share, kind="stable")].tolist():
                    a, b = find(int(label[p])), find(int(label[x]))
                    if a != b and overlap(bags.get(int(node[p]), group[p]["text"]), bags.get(int(node[x]), group[x]["text"])) >= LIMIT:
                        root[max(a, b)] = min(a, b)
                        yield int(label[p]), int(label[x])

        def groups():
            group, at = [], None
            for b in batches(source, 500):
                keys = b.column("keys").flatten().to_numpy().reshape(-1, BANDS)
                for r, own in zip(b.drop_columns(["keys"]).to_pylist(), keys, strict=True):
                    r["keys"] = own
                    key = r["key"], r["i"], r["j"]
                    if key != at and group:
                        yield group
                        group = []
                    at = key
                    group.append(r)
            if group:
                yield group

        for g in groups():
            if found := list(links(g)):
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*found, strict=True)], names=["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


def _key(text: Column) -> Column:
    """What _signed() gives as text_key."""
    return F.unhex(F.substring(F.sha2(F.coalesce(text, F.lit("")), 256), 1, 40))


def _nodes_of(docs: DataFrame, far: float = FAR) -> tuple[DataFrame, DataFrame]:
    """(doc_id, text_key of every row; text_key, low, class_low, first of every distinct text).

    low is the text's lowest doc_id, class_low the lowest of its class, and first is true for one text of each class, which
    has that doc_id.
    """
    signed = written(_signed(docs), "signatures")
    reps = written(signed.groupBy("text_key").agg(F.min("doc_id").alias("low")).select("text_key", "low", F.monotonically_increasing_id().alias("node")), "texts")
    of = reps.withColumnRenamed("low", "doc_id")
    nodes = written(signed.join(of, ["doc_id", "text_key"]).dropDuplicates(["node"]).select("node", "weight", "sketch", "keys"), "nodes")

    keyed = nodes.select("node", "weight", F.posexplode("keys").alias("band", "key"))
    shared = keyed.groupBy("key").agg(F.min("node").alias("a"), F.count("*").alias("n"), F.sum("weight").alias("shingles")).filter("n > 1")
    buckets = written(keyed.drop("weight").join(shared, "key"), "buckets")
    wanted = of.join(buckets.select("node").distinct(), "node", "left_semi")
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LOWEST)).alias("doc_id"), _key(F.col("text")).alias("text_key"), F.coalesce("text", F.lit("")).alias("text"))
    texts = written(rows.join(wanted, ["doc_id", "text_key"]).groupBy("node").agg(F.first("text").alias("text")), "bucket-texts")
    pairs = buckets.filter("a <> node").select("a", F.col("node").alias("b")).distinct()
    first = components(_verified(written(_near(pairs, nodes, far), "near"), texts))

    labelled = buckets.join(first, "node", "left").withColumn("label", F.coalesce("label", "node"))
    mixed = labelled.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo <> hi").select("key")
    rows = labelled.filter("n > 2").join(mixed, "key", "left_semi")  # of two, one was compared with the other
    parts = F.ceil(F.greatest(F.col("n") / BLOCK, F.least(F.col("n"), F.col("shingles") / BLOCK_SHINGLES))).cast("int")
    rows = rows.withColumn("side", F.pmod(F.xxhash64("node"), parts.cast("long")).cast("int"))
    rows = rows.withColumn("at", F.explode(F.transform(F.sequence(F.lit(0), parts - 1), lambda k: F.struct(F.least("side", k).alias("i"), F.greatest("side", k).alias("j")))))
    rows = written(rows.select("key", "band", "at.i", "at.j", "side", "node", "label"), "mixed-buckets")
    wide = nodes.select("node", "weight", "sketch", "keys").join(texts, "node").join(rows.select("node").distinct(), "node", "left_semi")
    rows = rows.join(wide, "node").repartition("key", "i", "j").sortWithinPartitions("key", "i", "j", "node")
    second = components(_between_labels(rows, far))

    one = first.withColumnRenamed("label", "near")
    two = second.select(F.col("node").alias("near"), F.col("label").alias("nearer"))
    named = reps.join(one, "node", "left").withColumn("near", F.coalesce("near", "node")).join(two, "near", "left")
    named = written(named.select("text_key", "node", "low", F.coalesce("nearer", "near").alias("label")), "labels")
    best = named.groupBy("label").agg(F.min(F.struct("low", "node")).alias("best"), F.count("*").alias("n")).filter("n > 1").select("label", "best")
    named = named.join(best, "label", "left")
    lowest = F.coalesce(F.col("best.low"), F.col("low")).alias("class_low")
    return signed.select("doc_id", "text_key"), named.select("text_key", "low", lowest, F.coalesce(F.col("best.node") == F.col("node"), F.lit(True)).alias("first"))


def classes(docs: DataFrame, far: float = FAR) -> DataFrame:
    """doc_id and class_id of every row: the lowest doc_id of its class.

    Null texts count as empty; texts without words are alike; a text of fewer than five words is one shingle. A class is
    one of texts: rows that share a doc_id or have none are in the class of their own text, so unlike texts with one lowest
    doc_id show the same class_id although their classes differ. A null doc_id stands below all others. An empty table
    gives no rows; other columns are ignored. far: pairs of a bucket whose signatures' estimate is below it aren't
    compared; 0 compares all.
    """
    rows, named = _nodes_of(docs, far)
    found = rows.join(named.select("text_key", "class_low"), "text_key")
    return found.select(F.when(F.col("doc_id") != LOWEST, F.col("doc_id")).alias("doc_id"), F.when(F.col("class_low") != LOWEST, F.col("class_low")).alias("class_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """One row of docs for each class of texts, in docs' own columns: one with the lowest doc_id of its class."""
    own_id, own_key = unused(docs, "_id"), unused(docs, "_key")
    kept = _nodes_of(docs)[1].filter("first").select(F.col("low").alias(own_id), F.col("text_key").alias(own_key))
    named = docs.withColumn(own_id, F.coalesce(F.col("doc_id").cast("long"), F.lit(LOWEST))).withColumn(own_key, _key(docs["text"]))
    return named.join(kept, [own_id, own_key], "left_semi").dropDuplicates([own_id, own_key]).select(*docs.columns)
