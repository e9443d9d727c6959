"""Token ids as binary: blocks of separately compressed documents with a shared zstandard dictionary.

A block is one row of a Parquet table, so that Spark's own writer commits it, on any store that Spark can write, and a
lost executor's blocks are written again. A block holds the frames of consecutive documents by doc_id, the offset of
each frame, the documents' ids and lengths, and the hash of the dictionary that its frames need; a reader that wants one
document reads its block, finds the frame by the offsets and decompresses that frame alone.

A document's ids are serialised as little-endian unsigned 16-bit integers where the vocabulary allows (else 32-bit).
The dictionary is trained on the serialised ids of a bounded sample of documents (by hash of doc_id).

Texts are cut at white space before encoding, as the tokenizer cuts them itself, and words into runs of letters and of
punctuation; what is distinct is encoded once per worker (bounded caches). Texts and words that the cut may not suit are
encoded whole, by the library's own normaliser.
"""

from __future__ import annotations

import hashlib
import json
import re
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import LOWEST, partitions, quantile_bounds, range_of, written

END_ID = 1
#: Most parts of words that a worker keeps encoded.
CACHE = 700_000
#: About so many bytes of frames make a block.
BLOCK_BYTES = 1 << 20
SAMPLE_DOCS, SAMPLE_IDS, DICT_BYTES, LEVEL = 2000, 4096, 65536, 3
#: White space of the tokenizer's own pattern. Python's split() knows these and four separators more (28 to 31).
_ODD = re.compile("[\x1c-\x1f]")
#: Texts of these characters are lowered and cut without the library.
_SAFE = re.compile("[\t-\r -~À-ÖØ-öø-ÿ]*")
#: Letters whose lower case and composed form are plain, and ASCII punctuation: a run of either is a part by itself.
_LETTERS = frozenset(c for c in map(chr, [*range(65, 91), *range(97, 123), *range(0xC0, 0x100)]) if c not in "×÷")
_POINTS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"


class Kept(dict):
    """A bounded cache that fills itself: make(key) for a key that isn't there.

    When it is full, it becomes the older half, whose entries come back as they are asked for.
    """

    def __init__(self, make, most: int = CACHE):
        super().__init__()
        self.make, self.most, self.older = make, most // 2, {}

    def __missing__(self, key):
        value = self.older.get(key)
        if value is None:
            value = self.make(key)
        if len(self) >= self.most:
            self.older = dict(self)
            self.clear()
        self[key] = value
        return value


class WordEncoder:
    """Serialised ids of texts for a tokenizer that never lets a token cross white space (checked on its file)."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        self.tok = Tokenizer.from_file(path)
        self.model = self.tok.model
        spec = json.loads(self.tok.to_str())
        self.code = "<u2" if max([*spec["model"]["vocab"].values(), *(a["id"] for a in spec["added_tokens"])]) < 65536 else "<u4"
        self.kind = {"<u2": "H", "<u4": "I"}[self.code]
        kinds = [n["type"] for n in (spec["normalizer"] or {}).get("normalizers", [])]
        steps = (spec["pre_tokenizer"] or {}).get("pretokenizers", [])
        plain = all(not (a["lstrip"] or a["rstrip"] or a["single_word"]) and not re.search(r"\s", a["content"]) for a in spec["added_tokens"])
        split = [p for p in steps if p["type"] == "Split"]
        #: White space is dropped, and what stands between is normalised and split by itself.
        self.by_word = plain and kinds == ["NFC", "Replace", "Lowercase"] and len(split) == 1 and split[0]["invert"] and split[0]["behavior"] == "Removed" and "\\s" in split[0]["pattern"]["Regex"]
        #: Runs of letters and of punctuation are parts, and their bytes are what the model sees.
        self.by_part = self.by_word and [p["type"] for p in steps] == ["Split", "ByteLevel"] and "[\\p{L}]+" in split[0]["pattern"]["Regex"] and "[^\\s\\p{L}\\p{N}]+" in split[0]["pattern"]["Regex"]
        level = ByteLevel(add_prefix_space=False, use_regex=False)
        self.shown = {c: level.pre_tokenize_str(chr(c))[0][0] for c in range(0xC0, 0x100)}
        self.parts = Kept(self._part)
        self.words = Kept(self._word, 20_000)

    def _pack(self, ids: list[int]) -> bytes:
        return array(self.kind, ids).tobytes()

    def _part(self, part: str) -> bytes:
        return self._pack([t.id for t in self.model.tokenize(part if part.isascii() else part.translate(self.shown))])

    def _word(self, word: str) -> bytes:
        if self.by_part:
            letters = word.rstrip(_POINTS)
            if _LETTERS.issuperset(letters):
                if len(letters) == len(word):
                    return self.parts[word.lower()]
                points = self.parts[word[len(letters) :]]
                return self.parts[letters.lower()] + points if letters else points
        return self._pack(self.tok.encode(word, add_special_tokens=False).ids)

    def encode(self, texts: list[str]) -> list[bytes]:
        if not self.by_word:
            return [self._pack(e.ids) for e in self.tok.encode_batch_fast(texts, add_special_tokens=False)]
        out: list[bytes | None] = [None] * len(texts)
        plain = []
        for k, t in enumerate(texts):
            if self.by_part and _SAFE.fullmatch(t) and "<|" not in t:
                plain.append(k)
            elif _ODD.search(t):
                out[k] = self._pack(self.tok.encode(t, add_special_tokens=False).ids)
            else:
                out[k] = b"".join(map(self.words.__getitem__, t.split()))
        for k, ids in zip(plain, self._plain([texts[k].lower() for k in plain]), strict=True):
            out[k] = ids
        return out

    def _look_up(self, words: list[str]) -> list[bytes]:
        known, parts, out = self.parts.get, self.parts, []
        for w in words:
            found = known(w)
            if found is None:
                letters = w.rstrip(_POINTS)
                if not _LETTERS.issuperset(letters):
                    found = self._word(w)
                elif len(letters) == len(w):
                    found = parts[w]
                else:
                    found = parts[letters] + parts[w[len(letters) :]]
            out.append(found)
        return out

    def _plain(self, texts: list[str]) -> list[bytes]:
        """Of texts whose white space is ASCII: cut by Arrow, and only what is distinct among all their words is looked up."""
        import numpy as np
        import pyarrow.compute as pc

        if not texts:
            return []
        cut = pc.ascii_split_whitespace(pa.array(texts, pa.large_string()))
        flat = cut.flatten().dictionary_encode()
        packed = self._look_up(flat.dictionary.to_pylist())
        ids, code = np.frombuffer(b"".join(packed), self.code), flat.indices.to_numpy()
        size = np.fromiter(map(len, packed), np.int64, len(packed)) // ids.itemsize
        begin, many = (np.cumsum(size) - size)[code], size[code]
        ends = np.concatenate([[0], np.cumsum(many)])
        ids = ids[np.repeat(begin - ends[:-1], many) + np.arange(ends[-1])]
        docs = ends[cut.offsets.to_numpy()].tolist()
        return [ids[a:b].tobytes() for a, b in zip(docs, docs[1:], strict=False)]


@lru_cache(1)
def encoder_of(path: str) -> WordEncoder:
    """One for each worker process, which serves many tasks."""
    return WordEncoder(path)


def batches(source: Iterator[pa.RecordBatch], rows: int = 1000, size: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about size bytes at most, so that long texts don't add up."""
    for b in source:
        lo = 0
        while lo < b.num_rows:
            n = min(rows, b.num_rows - lo)
            while n > 1 and b.slice(lo, n).nbytes > size:
                n = max(1, n // 2)
            yield b.slice(lo, n)
            lo += n


def encoded(docs: DataFrame, path: str, end_id: int | None = END_ID, compress=lambda: lambda ids: ids) -> DataFrame:
    """doc_id, n_tokens, ids (serialised) of every text; null texts are empty. compress() gives what is applied to ids."""

    def run(source):
        encoder, squeeze = encoder_of(path), compress()
        width = int(encoder.code[-1])
        tail = b"" if end_id is None else encoder._pack([end_id])
        for b in batches(source, 3000, 4 << 20):
            ids = [x + tail for x in encoder.encode([t or "" for t in b.column("text").to_pylist()])]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array([len(x) // width for x in ids], pa.int64()), pa.array(map(squeeze, ids), pa.binary())], names=["doc_id", "n_tokens", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids binary")


def train_dictionary(docs: DataFrame, path: str) -> bytes:
    """A dictionary trained on a bounded sample: about SAMPLE_DOCS rows at most, chosen by a hash of doc_id and text over all
    rows, and of each a stretch at a hashed place anywhere in its text, SAMPLE_IDS ids at most. b"" where that is too little
    to train on. Only how well frames are compressed depends on it."""
    import zstandard

    rows = docs.count()
    if not rows:
        return b""
    span = 8 * SAMPLE_IDS
    h = F.xxhash64(F.coalesce("doc_id", F.lit(LOWEST)), F.coalesce("text", F.lit(""))).bitwiseAND(F.lit((1 << 62) - 1))
    some = docs.withColumn("h", h).filter(F.col("h") < (1 << 62) * SAMPLE_DOCS // max(rows, SAMPLE_DOCS))
    place = F.pmod(F.col("h"), F.greatest(F.length("text") - span, F.lit(0)) + 1).cast("int") + 1
    chosen = some.select("doc_id", F.substring("text", place, F.lit(span)).alias("text"))
    samples = [r["ids"] for r in encoded(chosen, path).select(F.substring("ids", 1, 2 * SAMPLE_IDS).alias("ids")).limit(2 * SAMPLE_DOCS).collect()]
    try:
        return zstandard.train_dictionary(min(DICT_BYTES, max(256, sum(map(len, samples)) // 10)), [bytes(s) for s in samples if s]).as_bytes()
    except zstandard.ZstdError:
        return b""


BLOCKS = "range int, block int, docs long, tokens long, first_id long, last_id long, code string, dict_hash string, doc_ids binary, lengths binary, offsets binary, frames binary"


def write_blocks(docs: DataFrame, path: str, out: str, end_id: int | None = END_ID, ranges: int | None = None) -> bytes:
    """Writes out/blocks and out/dictionary; returns the dictionary. docs: doc_id, text."""
    spark = docs.sparkSession
    n = ranges or partitions(spark)
    dictionary = train_dictionary(docs, path)
    dict_hash = hashlib.sha256(dictionary).hexdigest()
    bounds = quantile_bounds(docs, "doc_id", n)

    def compress():
        import zstandard

        return zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None, write_content_size=True, write_checksum=False).compress

    code = encoder_of(path).code

    def pack(source):
        import numpy as np

        at, rows, size, no = None, [], 0, 0

        def block():
            ids, lengths, frames = zip(*rows, strict=True)
            ends = np.cumsum([0, *map(len, frames)], dtype="<u8")
            return {"range": at, "block": no, "docs": len(rows), "tokens": sum(lengths), "first_id": ids[0], "last_id": ids[-1], "code": code, "dict_hash": dict_hash, "doc_ids": np.asarray([LOWEST if i is None else i for i in ids], "<i8").tobytes(), "lengths": np.asarray(lengths, "<u8").tobytes(), "offsets": ends.tobytes(), "frames": b"".join(frames)}

        schema = pa.schema([("range", pa.int32()), ("block", pa.int32()), ("docs", pa.int64()), ("tokens", pa.int64()), ("first_id", pa.int64()), ("last_id", pa.int64()), ("code", pa.string()), ("dict_hash", pa.string()), ("doc_ids", pa.binary()), ("lengths", pa.binary()), ("offsets", pa.binary()), ("frames", pa.binary())])
        for b in source:
            for r, *row in zip(*(b.column(c).to_pylist() for c in ("range", "doc_id", "n_tokens", "ids")), strict=True):
                if rows and (r != at or size >= BLOCK_BYTES):
                    yield pa.RecordBatch.from_pylist([block()], schema)
                    rows, size, no = [], 0, no + 1
                if r != at:
                    at, no = r, 0
                rows.append(row)
                size += len(row[2])
        if rows:
            yield pa.RecordBatch.from_pylist([block()], schema)

    frames = encoded(docs, path, end_id, compress)
    dealt = frames.withColumn("range", range_of(F.coalesce("doc_id", F.lit(LOWEST)), bounds)).repartitionById(n, "range").sortWithinPartitions("range", "doc_id", "n_tokens", "ids")
    dealt.mapInArrow(pack, BLOCKS).write.parquet(f"{out}/blocks")
    spark.range(1).select(F.lit(dict_hash).alias("dict_hash"), F.lit(bytearray(dictionary)).alias("dictionary")).coalesce(1).write.parquet(f"{out}/dictionary")
    return dictionary


def frames_of(row: dict, dictionary: bytes, only: int | None = None):
    """(doc_id, serialised ids) of a block's documents, or of the document at position only."""
    import numpy as np
    import zstandard

    if hashlib.sha256(dictionary).hexdigest() != row["dict_hash"]:
        raise ValueError("the block was written with another dictionary")
    d = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)
    ids, ends, frames = np.frombuffer(row["doc_ids"], "<i8"), np.frombuffer(row["offsets"], "<u8").tolist(), memoryview(row["frames"])
    for k in range(len(ids)) if only is None else [only]:
        yield None if ids[k] == LOWEST else int(ids[k]), d.decompress(frames[ends[k] : ends[k + 1]])


def read_dictionary(spark: SparkSession, out: str) -> bytes:
    return bytes(spark.read.parquet(f"{out}/dictionary").first()["dictionary"])


def read_document(spark: SparkSession, out: str, doc_id: int):
    """The ids of one document: its block is found by the blocks' first and last ids, and only its frame is decompressed."""
    import numpy as np

    for row in spark.read.parquet(f"{out}/blocks").filter((F.col("first_id") <= doc_id) & (F.col("last_id") >= doc_id)).toLocalIterator():
        found = np.flatnonzero(np.frombuffer(row["doc_ids"], "<i8") == doc_id)
        if len(found):
            _, raw = next(frames_of(row.asDict(), read_dictionary(spark, out), int(found[0])))
            return np.frombuffer(raw, row["code"]).astype("uint32")
    return None


def read_index(spark: SparkSession, out: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of each document, read back from the blocks.

    start sums the tokens of all documents before, by doc_id: of the ranges before (summed for each range, as many rows
    as ranges), of the range's blocks before, and inside the block.
    """
    dictionary = read_dictionary(spark, out)
    blocks = spark.read.parquet(f"{out}/blocks")
    sums = blocks.groupBy("range").agg(F.sum("tokens").alias("tokens")).orderBy("range").collect()
    total, starts = 0, []
    for r in sums:
        starts.append((r["range"], total))
        total += r["tokens"]
    ahead = Window.partitionBy("range").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    begins = F.broadcast(spark.createDataFrame(starts, "range int, begin long"))
    where = blocks.select("range", "block", "tokens").join(begins, "range").select("range", "block", (F.col("begin") + F.coalesce(F.sum("tokens").over(ahead), F.lit(0))).alias("begin"))

    def run(source):
        import numpy as np

        for b in source:
            for row in b.to_pylist():
                out, at = [], row["begin"]
                for doc_id, raw in frames_of(row, dictionary):
                    ids = np.frombuffer(raw, row["code"])
                    out.append((doc_id, at, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                    at += len(ids)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return blocks.select("range", "block", "code", "dict_hash", "doc_ids", "offsets", "frames").join(where, ["range", "block"]).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_ids(docs: DataFrame, path: str, out: str) -> DataFrame:
    """Encodes and writes every text of docs under out, and returns read_index() of what was written.

    Null texts are empty (they have the end id alone); repeated rows are documents of their own, ordered by length and
    content; null ids come first; an empty table gives no rows; other columns are ignored.
    """
    write_blocks(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), path, out)
    return read_index(docs.sparkSession, out)
