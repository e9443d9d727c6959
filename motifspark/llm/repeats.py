"""Substring dedup: word sequences that occur more than once, found by recompression.

1. Every text is recompressed for a few rounds. All windows of 35 words with the same anchor symbol form a block (see
   recompression.py): about one row for nine words, with the anchor's name and a hash of the block's words.
2. Anchors that occur once anywhere can't lie in a repeated window; their blocks are dropped. Blocks whose words occur
   again are repeated as a whole.
3. What is left are blocks at the ends of repeats, which share an anchor but not all words. Each distinct one's windows
   are hashed and counted within the anchor, one text for each distinct block.
4. Every span found names another place that holds the same words. Neighbouring spans with one such place are joined, the
   words there are fetched, and each text is compared with them, word by word, before anything is removed. Names are
   hashes, so unlike words may share one; then the comparison fails, and the job stops and asks for another seed.
5. The words that the spans cover are removed.

Equal blocks in one Arrow batch are compared and summed before anything is shuffled, so copies and common passages cost a
row for each batch, not for each occurrence; counts are aggregated in two steps and joined to rows, never collected by
anchor.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWEST, WORD, unused, written
from .tokenids import batches

WINDOW, ROUNDS = 35, 4
_WORD = re.compile(WORD)
_BLOCK = "name long, content long, doc_id long, tag long, lo int, hi int, copies long"


def _tag(text) -> Column:
    """A 64-bit hash of a text; null counts as empty."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def _keyed(docs: DataFrame) -> DataFrame:
    """doc_id, tag, text: the tag (a hash of the text) tells apart texts that share a doc_id or have none."""
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LOWEST)).alias("doc_id"), _tag(F.col("text")).alias("tag"), F.coalesce("text", F.lit("")).alias("text"))


def _summed(np, keys, copies):
    """(first row of each distinct key, its sum, the rows whose key others share, the first row of each of theirs)."""
    order = np.lexsort(keys)
    new = np.ones(len(order), bool)
    new[1:] = np.logical_or.reduce([k[order][1:] != k[order][:-1] for k in keys])
    at = np.flatnonzero(new)
    sums = np.add.reduceat(copies[order], at) if len(at) else copies[:0]
    size = np.diff(np.append(at, len(order)))
    many, first = np.repeat(size > 1, size), np.repeat(order[at], size)
    shared, its = order[many], first[many]
    by_row = np.argsort(shared)
    return order[at], sums, shared[by_row], its[by_row]


CLASH = "unlike words share a name: pass another seed"


def _same_words(np, h, a, b, size) -> None:
    """Raises unless the stretches of size words from a and from b are equal."""
    for lo in range(0, len(a), 20_000):
        n = size[lo : lo + 20_000]
        off = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        if (h[np.repeat(a[lo : lo + 20_000], n) + off] != h[np.repeat(b[lo : lo + 20_000], n) + off]).any():
            raise ValueError(CLASH)


def _blocks(rows: DataFrame, window: int, rounds: int, seed: int) -> DataFrame:
    """Blocks, equal ones of a batch summed; and, with null name, spans that the batch alone shows to be repeated."""

    def run(source):
        import numpy as np

        from .recompression import blocks
        from .words import word_hashes

        schema = pa.schema([("name", pa.int64()), ("content", pa.int64()), ("doc_id", pa.int64()), ("tag", pa.int64()), ("lo", pa.int32()), ("hi", pa.int32()), ("copies", pa.int64())])
        for b in batches(source, 2000, 2 << 20):
            texts = b.column("text").to_pylist()
            h, n = word_hashes(texts, seed)
            name, content, doc, lo, hi = blocks(h, n, window, rounds)
            if not len(name):
                continue
            doc_id, tag = (b.column(c).to_numpy(zero_copy_only=False)[doc] for c in ("doc_id", "tag"))
            keep, copies, many, first = _summed(np, (content, name), np.ones(len(name), np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (name[keep].view(np.int64), content[keep].view(np.int64), doc_id[keep], tag[keep], lo[keep].astype(np.int32), hi[keep].astype(np.int32), copies)], schema=schema)
            if len(many):  # compared with the first of their equals; then neighbours in a text become one span
                if not distinct_words(texts, h):
                    raise ValueError(CLASH)
                start, size = (np.cumsum(n) - n)[doc] + lo, hi - lo + window
                if (size[many] != size[first]).any():
                    raise ValueError(CLASH)
                _same_words(np, h, start[many], start[first], size[many])
                d, x, y = doc[many], lo[many], hi[many]
                new = np.ones(len(d), bool)
                new[1:] = (d[1:] != d[:-1]) | (x[1:] != y[:-1] + 1)
                at = np.flatnonzero(new)
                end = np.append(at[1:], len(d)) - 1
                none = pa.nulls(len(at), pa.int64())
                yield pa.RecordBatch.from_arrays([none, none, *(pa.array(v) for v in (doc_id[many][at], tag[many][at], x[at].astype(np.int32), y[end].astype(np.int32))), none], schema=schema)

    return rows.mapInArrow(run, _BLOCK)


def distinct_words(texts: list[str], h) -> bool:
    """Whether the texts' words have as many hashes as there are different words."""
    import numpy as np

    words: set[bytes] = set()
    for t in texts:
        if t:
            words.update(t.encode("utf-8", "surrogatepass").split())
    return len(words) == len(np.unique(h))


def _windows(rows: DataFrame, window: int, seed: int) -> DataFrame:
    """name, hash of the window's words, place and copies, for all windows of the blocks in rows (a text and its blocks)."""

    def run(source):
        import numpy as np

        from .recompression import Spans
        from .words import word_hashes

        for b in batches(source, 500):
            h, n = word_hashes(b.column("text").to_pylist(), seed)
            found = b.column("found").to_pylist()
            doc = np.repeat(np.arange(len(n)), [len(f) for f in found])
            if not len(doc):
                continue
            name, lo, hi, copies = (np.array([x[c] for f in found for x in f], np.int64) for c in ("name", "lo", "hi", "copies"))
            size = hi - lo + 1
            k = np.repeat(np.arange(len(doc)), size)
            s = np.arange(len(k)) - np.repeat(np.cumsum(size) - size, size) + lo[k]
            at = s + (np.cumsum(n) - n)[doc[k]]
            hashed = Spans(h).of(at, at + window).view(np.int64)
            doc_id, tag = (b.column(c).to_numpy(zero_copy_only=False)[doc[k]] for c in ("doc_id", "tag"))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (name[k], hashed, doc_id, tag, s.astype(np.int32), copies[k])], names=["name", "hashed", "doc_id", "tag", "lo", "copies"])

    return rows.mapInArrow(run, "name long, hashed long, doc_id long, tag long, lo int, copies long")


def joined(found: list[tuple]) -> list[tuple]:
    """(lo, hi, other's doc_id, tag, lo) for stretches of spans that follow each other and whose other places do, too."""
    out: list[list] = []
    for doc_id, tag, shift, lo, hi in sorted((x["doc_id"], x["tag"], x["at"] - lo, lo, hi) for lo, hi, x in found):
        if out and out[-1][:3] == [doc_id, tag, shift] and lo <= out[-1][4] + 1:
            out[-1][4] = max(out[-1][4], hi)
        else:
            out.append([doc_id, tag, shift, lo, hi])
    return [(lo, hi, doc_id, tag, lo + shift) for doc_id, tag, shift, lo, hi in out]


_CLAIM = "doc_id long, tag long, lo int, hi int, other_id long, other_tag long, at int"


def _claims(rows: DataFrame) -> DataFrame:
    """One row for each stretch of joined() spans. rows: doc_id, tag, lo, hi, other (doc_id, tag, at)."""
    rows = rows.groupBy("doc_id", "tag").agg(F.collect_set(F.struct("lo", "hi", "other")).alias("found"))

    def run(source):
        for b in batches(source, 500):
            out = [(i, t, *x) for i, t, f in zip(*(b.column(c).to_pylist() for c in ("doc_id", "tag", "found")), strict=True) for x in joined([tuple(y.values()) for y in f])]
            lo, hi, at = ([r[k] for r in out] for k in (2, 3, 6))
            cols = [pa.array([r[k] for r in out], pa.int64()) for k in (0, 1)] + [pa.array(lo, pa.int32()), pa.array(hi, pa.int32())] + [pa.array([r[k] for r in out], pa.int64()) for k in (4, 5)] + [pa.array(at, pa.int32())]
            yield pa.RecordBatch.from_arrays(cols, names=[c.split()[0] for c in _CLAIM.split(", ")])

    return rows.mapInArrow(run, _CLAIM)


def _fetched(claims: DataFrame, rows: DataFrame, window: int) -> DataFrame:
    """doc_id, tag, lo, hi, words: the words at the other place that a stretch is to be compared with."""
    wanted = claims.select(F.col("other_id").alias("doc_id"), F.col("other_tag").alias("tag")).distinct()
    texts = rows.join(wanted, ["doc_id", "tag"], "left_semi").dropDuplicates(["doc_id", "tag"])
    both = claims.join(texts.select(F.col("doc_id").alias("other_id"), F.col("tag").alias("other_tag"), "text"), ["other_id", "other_tag"])

    def run(source):
        last, words = None, []
        for b in batches(source, 500):
            out = []
            for i, t, at, lo, hi, text in zip(*(b.column(c).to_pylist() for c in ("other_id", "other_tag", "at", "lo", "hi", "text")), strict=True):
                if (i, t) != last:
                    last, words = (i, t), _WORD.findall(text)
                out.append(" ".join(words[at : at + hi - lo + window]))
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("doc_id", "tag", "lo", "hi")), pa.array(out, pa.string())], names=["doc_id", "tag", "lo", "hi", "words"])

    return both.mapInArrow(run, "doc_id long, tag long, lo int, hi int, words string")


def repeated_spans(docs: DataFrame, window: int = WINDOW, rounds: int = ROUNDS, seed: int = 0) -> DataFrame:
    """doc_id, tag, spans: for texts with repeated windows, (first, last) window starts of stretches of such windows, and the
    words that they are to be compared with (null where that is done)."""
    rows = _keyed(docs)
    every = written(_blocks(rows, window, rounds, seed), "blocks")
    blocks = every.filter("name is not null")
    shared = blocks.groupBy("name").agg(F.sum("copies").alias("n")).filter("n > 1").select("name")
    blocks = written(blocks.join(shared, "name", "left_semi"), "shared-blocks")

    own = F.struct("doc_id", "tag", "lo", "hi")
    distinct = blocks.groupBy("name", "content").agg(F.sum("copies").alias("copies"), F.min(own).alias("one"))
    again = distinct.filter("copies > 1").select("name", "content", "one")
    whole = blocks.join(again, ["name", "content"]).withColumn("other", F.struct("one.doc_id", "one.tag", F.col("one.lo").alias("at")))
    unlike = distinct.groupBy("name").agg(F.count("*").alias("n"), F.min("copies").alias("least")).filter("n > 1 and least = 1").select("name")
    ends = distinct.join(unlike, "name", "left_semi").select("one.*", "name", "copies")
    ends = ends.groupBy("doc_id", "tag").agg(F.collect_list(F.struct("name", "lo", "hi", "copies")).alias("found"))
    texts = rows.join(ends, ["doc_id", "tag"]).dropDuplicates(["doc_id", "tag"])
    windows = written(_windows(texts, window, seed), "windows")
    again = windows.groupBy("name", "hashed").agg(F.sum("copies").alias("n"), F.min(F.struct("doc_id", "tag", F.col("lo").alias("at"))).alias("other")).filter("n > 1").select("name", "hashed", "other")
    partly = windows.filter("copies = 1").join(again, ["name", "hashed"]).withColumn("hi", F.col("lo"))

    place = ["doc_id", "tag", "lo", "hi", "other"]
    found = whole.select(*place).unionByName(partly.select(*place))
    alone = (F.col("other.doc_id") == F.col("doc_id")) & (F.col("other.tag") == F.col("tag")) & (F.col("other.at") == F.col("lo"))
    found = written(found.withColumn("other", F.when(~alone, F.col("other"))), "spans")
    claims = written(_claims(found.filter("other is not null")), "claims")
    sure = every.filter("name is null").select("doc_id", "tag", "lo", "hi").unionByName(found.filter("other is null").select("doc_id", "tag", "lo", "hi"))
    spans = sure.withColumn("words", F.lit(None).cast("string")).unionByName(_fetched(claims, rows, window))
    return spans.groupBy("doc_id", "tag").agg(F.collect_set(F.struct("lo", "hi", "words")).alias("spans"))


def covered(spans, words: int, window: int):
    """Which of so many words the windows that begin in the spans cover."""
    import numpy as np

    edge = np.zeros(words + 1, np.int64)
    for x in spans or ():
        edge[x["lo"]] += 1
        edge[min(words, x["hi"] + window)] -= 1
    return np.cumsum(edge[:-1]) > 0


def _kept(text: str, spans, window: int) -> tuple[int, int, str]:
    """(number of words, of removed words, the others joined by one space)."""
    words = _WORD.findall(text)
    if not spans:
        return len(words), 0, " ".join(words)
    for x in spans:
        if x["words"] is not None and " ".join(words[x["lo"] : x["hi"] + window]) != x["words"]:
            raise ValueError(CLASH)
    gone = covered(spans, len(words), window)
    left = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
    return len(words), len(words) - len(left), " ".join(left)


def remove_repeats(docs: DataFrame, window: int = WINDOW, rounds: int = ROUNDS, seed: int = 0) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row of docs.

    Null texts have no words; texts shorter than a window keep all; repeated rows are occurrences of their own, so all
    their windows are removed; an empty table gives no rows; other columns are ignored.
    """
    spans = repeated_spans(docs, window, rounds, seed)

    def run(source):
        for b in batches(source, 500):
            found = [_kept(t, s, window) for t, s in zip(b.column("text").to_pylist(), b.column("spans").to_pylist(), strict=True)]
            doc_id = [None if i == LOWEST else i for i in b.column("doc_id").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(doc_id, pa.int64()), pa.array([f[0] for f in found], pa.int64()), pa.array([f[1] for f in found], pa.int64()), pa.array([hashlib.sha256(f[2].encode("utf-8", "surrogatepass")).hexdigest() for f in found], pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return _keyed(docs).join(spans, ["doc_id", "tag"], "left").select("doc_id", "text", "spans").mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string")


#: remove_repeats(documents) from its definition: every window written out and counted. Windows are told apart by md5 of
#: their words, joined by a space, which no word holds.
REMOVED_SQL = f"""with d as materialized (select row_number() over () as r, doc_id, regexp_extract_all(coalesce("text", ''), '{WORD}') as ws from documents),
starts as (select r, ws, unnest(range(1, len(ws) - {WINDOW - 2})) as i from d where len(ws) >= {WINDOW}),
windows as materialized (select r, i, md5(array_to_string(ws[i : i + {WINDOW - 1}], ' ')) as k from starts),
again as (select k from windows group by k having count(*) > 1),
gone as (select distinct w.r, w.i + o.range as j from windows w join again using (k) cross join range({WINDOW}) o),
words as (select r, unnest(ws) as word, unnest(range(1, len(ws) + 1)) as j from d),
sums as (select r, count(*) as n, count(gone.j) as removed, string_agg(word, ' ' order by j) filter (gone.j is null) as kept from words left join gone using (r, j) group by r)
select doc_id, coalesce(n, 0) as n_words, coalesce(removed, 0) as n_removed, sha256(coalesce(kept, '')) as kept_sha256 from d left join sums using (r)"""


def without_repeats(docs: DataFrame, window: int = WINDOW, rounds: int = ROUNDS, seed: int = 0) -> DataFrame:
    """docs with the repeated words removed from text, and n_chars (if there) of what is left; other texts unchanged."""
    own_id, own_tag, own_spans = (unused(docs, n) for n in ("_id", "_tag", "_spans"))
    spans = repeated_spans(docs, window, rounds, seed).select(F.col("doc_id").alias(own_id), F.col("tag").alias(own_tag), F.col("spans").alias(own_spans))
    rows = docs.withColumn(own_id, F.coalesce(docs["doc_id"].cast("long"), F.lit(LOWEST))).withColumn(own_tag, _tag(docs["text"]))
    rows = rows.join(spans, [own_id, own_tag], "left").select(*docs.columns, own_spans)
    columns = docs.columns
    at, chars = columns.index("text"), columns.index("n_chars") if "n_chars" in columns else None

    def run(source):
        for b in batches(source, 500):
            texts = [t if not s else _kept(t, s, window)[2] for t, s in zip(b.column(at).to_pylist(), b.column(len(columns)).to_pylist(), strict=True)]
            out = list(b.columns[: len(columns)])
            if chars is not None:
                changed = [n if not s else len(t) for n, t, s in zip(out[chars].to_pylist(), texts, b.column(len(columns)).to_pylist(), strict=True)]
                out[chars] = pa.array(changed, out[chars].type)
            out[at] = pa.array(texts, out[at].type)
            yield pa.RecordBatch.from_arrays(out, names=columns)

    return rows.mapInArrow(run, docs.schema)
