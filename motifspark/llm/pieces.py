"""SentencePiece models on the tokenizers library, and count-only Viterbi over their pieces.

load() reads a model file's protobuf by its wire format (pieces, scores, kinds, normaliser and trainer settings); build()
makes the tokenizers-library tokenizer of it: normaliser, metaspace marker, unigram scores or the merges that the scores
rank, and byte fallback. A space is turned into a marker before encoding, and where no piece has a marker after another
character (checked on the file), no token crosses from a word into the next marker. Texts are then cut there, and each
distinct cut is encoded once per task (bounded cache) in multithreaded batches, checked against the sentencepiece
library as it is encoded. Other models' texts are encoded whole.
"""

from __future__ import annotations

import json
import re
import struct
import zlib
from array import array
from dataclasses import dataclass
from functools import cached_property, lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tokenids import Kept, batches

MARK = "▁"
# Fixed values of the model format.
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, BPE = 1, 2
UNKNOWN_PENALTY = 10.0
_HIDDEN = "\ufdd0"

#: Most distinct parts that a worker keeps.
CACHE = 300_000
#: One of so many texts is compared whole, too.
WHOLE = 256
#: Most parts whose number of pieces a worker keeps.
COUNTS = 800_000


def _fields(data: bytes):
    """(number, value) of a protobuf message: ints for varints and fixed sizes, bytes for the rest."""
    at = 0

    def varint() -> int:
        nonlocal at
        x = shift = 0
        while True:
            b = data[at]
            at += 1
            x |= (b & 127) << shift
            if b < 128:
                return x
            shift += 7

    while at < len(data):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        else:
            size = {1: 8, 5: 4}.get(kind) or varint()
            yield key >> 3, data[at : at + size]
            at += size


@dataclass(frozen=True)
class Model:
    pieces: list[tuple[str, float, int]]  # piece, score, kind
    kind: int
    byte_fallback: bool
    charsmap: bytes
    add_prefix: bool
    trim_spaces: bool
    escape_spaces: bool
    space_at_end: bool

    @cached_property
    def cuts(self) -> bool:
        """No piece has a marker behind another character, so a text can be cut before each run of markers."""
        return self.escape_spaces and not self.space_at_end and not self.charsmap and not any(MARK in p.lstrip(MARK) for p, _, _ in self.pieces)

    @cached_property
    def unknown(self) -> int:
        return next(i for i, (_, _, k) in enumerate(self.pieces) if k == UNKNOWN)


def load(path: str) -> Model:
    """The model file; null or missing settings have the format's defaults."""
    with open(path, "rb") as f:
        return parse(f.read())


def parse(data: bytes) -> Model:
    pieces, trainer, norm = [], {}, {}
    for n, v in _fields(data):
        if n == 1:
            p = dict(_fields(v))
            pieces.append((p.get(1, b"").decode(), struct.unpack("<f", p[2])[0] if 2 in p else 0.0, p.get(3, NORMAL)))
        elif n == 2:
            trainer = dict(_fields(v))
        elif n == 3:
            norm = dict(_fields(v))
    return Model(pieces, trainer.get(3, UNIGRAM), bool(trainer.get(35, 0)), norm.get(2, b""), bool(norm.get(3, 1)), bool(norm.get(4, 1)), bool(norm.get(5, 1)), bool(trainer.get(24, 0)))


def merges(model: Model) -> list[tuple[str, str]]:
    """Of a ranked vocabulary, all pairs of pieces that make a piece, best result first; a result's pairs by their ids."""
    rank = {p: i for i, (p, _, k) in enumerate(model.pieces) if k in (NORMAL, USER_DEFINED, UNUSED)}
    out = []
    for p, i in rank.items():
        pairs = [(rank[p[:c]], rank[p[c:]]) for c in range(1, len(p)) if p[:c] in rank and p[c:] in rank]
        out += [(-model.pieces[i][1], *ab) for ab in sorted(pairs)]
    out.sort(key=lambda x: x[0])
    return [(model.pieces[a][0], model.pieces[b][0]) for _, a, b in out]


def build(model: Model, as_kind: int | None = None):
    """The tokenizer. as_kind reads the pieces and scores as another kind of model than the file's."""
    from tokenizers import Regex, Tokenizer, decoders, models, normalizers

    kind = as_kind or model.kind
    if kind == UNIGRAM:
        # control pieces keep their ids, under names that no text has: they aren't matched in text
        tok = Tokenizer(models.Unigram([(_HIDDEN + p if k in (CONTROL, UNKNOWN) else p, s) for p, s, k in model.pieces], model.unknown, model.byte_fallback))
    elif kind == BPE:
        vocab = {p: i for i, (p, _, _) in enumerate(model.pieces)}
        tok = Tokenizer(models.BPE(vocab, merges(model), unk_token=model.pieces[model.unknown][0], fuse_unk=True, byte_fallback=model.byte_fallback))
    else:
        raise ValueError(f"model kind {kind} is neither unigram nor ranked pairs")
    steps = []
    if model.charsmap:
        steps.append(normalizers.Precompiled(model.charsmap))
    if model.trim_spaces:
        steps += [normalizers.Replace(Regex("^ +| +$"), ""), normalizers.Replace(Regex(" {2,}"), " ")]
    if model.add_prefix:
        steps.append(normalizers.Prepend(" "))
    if model.escape_spaces:
        steps.append(normalizers.Replace(" ", MARK))
    tok.normalizer = normalizers.Sequence(steps)
    tok.decoder = decoders.Sequence([decoders.Replace(MARK, " "), decoders.ByteFallback(), decoders.Fuse(), *([decoders.Strip(" ", 1, 0)] if model.add_prefix else [])])
    return tok


def segments(model: Model, text: str) -> list[str] | None:
    """The text with a space before it (if the model adds one), cut before each run of spaces; None: encode it whole."""
    if not model.cuts or model.trim_spaces or MARK in text:
        return None
    if not text:
        return []
    text = " " + text if model.add_prefix else text
    parts = text.split(" ")
    if "" not in parts[1:]:  # single spaces only
        return ([parts[0]] if parts[0] else []) + [" " + p for p in parts[1:]]
    return re.findall(" *[^ ]+| +", text)


class PieceEncoder:
    """ids of texts; parity: whether the sentencepiece library gives the same; round trip: whether they decode to the text.

    Both are found for each distinct part, where texts are cut, and hold for a text if they hold for all its parts. One of
    WHOLE texts (by checksum) is besides given whole to both libraries, and to the library's decoder.
    """

    def __init__(self, path: str, verify: bool = True):
        import os

        import sentencepiece
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "true")
        self.model = load(path)
        self.tok = build(self.model)
        self.tok.encode_special_tokens = True
        self.bare = Tokenizer.from_str(json.dumps(json.loads(self.tok.to_str()) | {"normalizer": None}))  # for marked parts
        self.reference = sentencepiece.SentencePieceProcessor(model_file=path) if verify else None
        self.bytes_of = [bytes([int(p[3:5], 16)]) if k == BYTE else b"" if k == CONTROL else p.replace(MARK, " ").encode() for p, _, k in self.model.pieces]
        self.known: dict[str, bytes] = {}  # ids of parts
        self.older: dict[str, bytes] = {}  # the same, of the time before known was last full
        self.unlike: set[str] = set()  # parts without parity
        self.lossy: set[str] = set()  # parts that don't decode to themselves

    def _agree(self, texts: list[str], ids: list[list[int]]) -> list[bool]:
        if self.reference is None:
            return [True] * len(texts)
        alone = [self.reference.piece_to_id(MARK)]
        return [b == (a if t else alone if b else []) for t, a, b in zip(texts, self.reference.encode(texts, num_threads=1), ids, strict=True)]

    def _learn(self, parts: list[str]) -> None:
        """Makes the parts known; they are encoded in multithreaded batches."""
        if len(self.known) + len(parts) > CACHE // 2:
            self.older, self.known = self.known, {}
        known, older = self.known, self.older
        new = []
        for s in parts:
            if s not in known:
                if s in older:
                    known[s] = older[s]
                else:
                    new.append(s)
        for lo in range(0, len(new), 10_000):
            part = new[lo : lo + 10_000]
            ids = [e.ids for e in self.bare.encode_batch_fast([s.replace(" ", MARK) for s in part], add_special_tokens=False)]
            own = [s[1:] if self.model.add_prefix and s[:1] == " " else s for s in part]
            same = self._agree(own, ids)
            known.update(zip(part, [array("I", i).tobytes() for i in ids], strict=True))
            piece = self.bytes_of.__getitem__
            for s, i, ok in zip(part, ids, same, strict=True):
                if not ok:
                    self.unlike.add(s)
                if b"".join(map(piece, i)) != s.encode("utf-8", "surrogatepass"):
                    self.lossy.add(s)

    def encode(self, texts: list[str]) -> list[tuple[bytes, bool, bool]]:
        """(ids as little-endian unsigned 32-bit integers, parity, round trip) of each text."""
        out: list = [None] * len(texts)
        spaced, whole = [], []
        for k, t in enumerate(texts):
            if self.model.cuts and self.model.add_prefix and not self.model.trim_spaces and t and "  " not in t and t[0] != " " and t[-1] != " " and MARK not in t:
                spaced.append(k)
            elif (c := segments(self.model, t)) is None:
                whole.append(k)
            else:
                self._learn(list(set(c)))
                out[k] = b"".join(map(self.known.__getitem__, c)), self.unlike.isdisjoint(c), self.lossy.isdisjoint(c)
        ids = [e.ids for e in self.tok.encode_batch_fast([texts[k] for k in whole], add_special_tokens=False)]
        for k, i, ok in zip(whole, ids, self._agree([texts[k] for k in whole], ids), strict=True):
            out[k] = array("I", i).tobytes(), ok, self.decode(i) == texts[k]
        for k, found in zip(spaced, self._spaced([texts[k] for k in spaced]), strict=True):
            out[k] = found
        if self.reference is not None:
            asked = set(whole)
            again = [k for k, t in enumerate(texts) if k not in asked and zlib.crc32(t.encode("utf-8", "surrogatepass")) % WHOLE == 0]
            for k, ok in zip(again, self.whole_parity([texts[k] for k in again], [out[k][0] for k in again]), strict=True):
                out[k] = out[k][0], out[k][1] and ok, out[k][2]
        return out

    def whole_parity(self, texts: list[str], ids: list[bytes]) -> list[bool]:
        """Whether both libraries, given the whole texts, encode them to these ids."""
        found = [e.ids for e in self.tok.encode_batch_fast(texts, add_special_tokens=False)]
        return [ok and array("I", i).tobytes() == x for ok, i, x in zip(self._agree(texts, found), found, ids, strict=True)]

    def _spaced(self, texts: list[str]):
        """Of texts with single spaces between: cut by Arrow, and only what is distinct among all their parts is looked up."""
        import numpy as np
        import pyarrow.compute as pc

        if not texts:
            return
        cut = pc.split_pattern(pa.array(texts, pa.large_string()), " ")
        flat = cut.flatten().dictionary_encode()
        parts = [" " + p for p in flat.dictionary.to_pylist()]
        self._learn(parts)
        packed = list(map(self.known.__getitem__, parts))
        ids, code = np.frombuffer(b"".join(packed), "<u4"), flat.indices.to_numpy()
        size = np.fromiter(map(len, packed), np.int64, len(packed)) // 4
        begin, many = (np.cumsum(size) - size)[code], size[code]
        ends = np.concatenate([[0], np.cumsum(many)])
        ids = ids[np.repeat(begin - ends[:-1], many) + np.arange(ends[-1])]
        at = cut.offsets.to_numpy()
        docs = ends[at].tolist()
        flags = []
        for wrong in (self.unlike, self.lossy):
            bad = np.array([p in wrong for p in parts]) if wrong else None
            flags.append(np.logical_or.reduceat(bad[code], at[:-1]).tolist() if bad is not None and bad.any() else [False] * len(texts))
        for a, b, x, y in zip(docs, docs[1:], *flags, strict=False):
            yield ids[a:b].tobytes(), not x, not y

    def decode(self, ids) -> str:
        """The text of ids, by the tokenizers library's decoder."""
        return self.tok.decode(list(ids), skip_special_tokens=True)


@lru_cache(1)
def encoder_of(path: str) -> PieceEncoder:
    """One for each worker process, which serves many tasks."""
    return PieceEncoder(path)


def encode_documents(docs: DataFrame, path: str, with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_crc32, parity, round_trip and (if asked for) ids of every text.

    parity: the sentencepiece library gives the same ids for all parts (and for one of WHOLE texts, as a whole); round_trip: the decoded ids give the text back
    (a model that trims spaces or normalises gives the normalised text, which then differs). Null texts are empty;
    repeated rows are kept; an empty table gives no rows; other columns are ignored.
    """
    schema = "doc_id long, n_tokens long, ids_crc32 long, parity boolean, round_trip boolean" + ", ids array<int>" * with_ids

    def run(source):
        import numpy as np

        encoder = encoder_of(path)
        for b in batches(source, 3000, 4 << 20):
            found = encoder.encode([t or "" for t in b.column("text").to_pylist()])
            size = np.fromiter((len(x) // 4 for x, _, _ in found), np.int64, len(found))
            cols = [b.column("doc_id").cast(pa.int64()), pa.array(size), pa.array([zlib.crc32(x) for x, _, _ in found], pa.int64()), pa.array([ok for _, ok, _ in found], pa.bool_()), pa.array([ok for _, _, ok in found], pa.bool_())]
            if with_ids:
                ends = np.concatenate([[0], np.cumsum(size)])
                cols.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.frombuffer(b"".join(x for x, _, _ in found), "<i4"))))
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_tokens", "ids_crc32", "parity", "round_trip", "ids"][: len(cols)])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


class Counter:
    """The number of pieces of the best segmentation, without making it.

    An Aho-Corasick automaton enumerates the pieces that end at each position of a text. Best scores are carried by
    end position, with the number of pieces of the path. Ties are the tokenizers library's: among equally good ways to
    reach a position, the one whose last piece begins first; a character that no piece of its own covers may be an
    unknown, at the lowest score less the penalty; runs of unknowns count as one token, or by their bytes.
    """

    def __init__(self, model: Model):
        import ahocorasick

        self.model = model
        self.auto = ahocorasick.Automaton()
        low = min(s for _, s, k in model.pieces if k == NORMAL)
        self.unknown = low - UNKNOWN_PENALTY
        for i, (p, s, _) in enumerate(model.pieces):
            if p and model.pieces[i][2] in (NORMAL, USER_DEFINED):  # only these are matched in text
                self.auto.add_word(p, (len(p), s))
        self.auto.make_automaton()
        self.bytes_known = model.byte_fallback and sum(k == BYTE for _, _, k in model.pieces) == 256
        self.parts = Kept(lambda s: self.viterbi(s.replace(" ", MARK)), COUNTS)
        #: Sums of whole-numbered scores are exact, so that a text's best path is its parts' best paths.
        self.exact = all(s == int(s) for _, s, _ in model.pieces)

    def viterbi(self, text: str) -> int:
        """text with markers for spaces."""
        n = len(text)
        best: list[float | None] = [0.0] + [None] * n
        count = [0] * (n + 1)
        open_ = [False] * (n + 1)  # the path ends in an unknown
        ends: list[list[tuple[int, float]]] = [[] for _ in range(n)]
        single = [False] * n
        for end, (size, score) in self.auto.iter(text):
            ends[end].append((size, score))
            if size == 1:
                single[end] = True
        for end in range(n):
            # longest first: of equally good last pieces, the one that begins first stays
            choices = sorted(ends[end], reverse=True)
            if not single[end]:
                choices.append((1, None))
            top, size_, unknown = None, 0, False
            for size, score in choices:
                before = best[end + 1 - size]
                if before is None:
                    continue
                total = before + (self.unknown if score is None else score)
                if top is None or total > top:
                    top, size_, unknown = total, size, score is None
            best[end + 1], open_[end + 1] = top, unknown
            at = end + 1 - size_
            if not unknown:
                count[end + 1] = count[at] + 1
            elif self.bytes_known:
                count[end + 1] = count[at] + len(text[end].encode())
            else:
                count[end + 1] = count[at] + (not open_[at])
        return count[n]

    def count(self, text: str) -> int:
        """Tokens of a text as given."""
        cut = segments(self.model, text) if self.exact and self.bytes_known else None
        if cut is None:
            return self.viterbi(normalised(self.model, text))
        return sum(map(self.parts.__getitem__, cut))


@lru_cache(1)
def counter_of(path: str) -> Counter:
    """One for each worker process, which serves many tasks."""
    return Counter(load(path))


def normalised(model: Model, text: str) -> str:
    if model.charsmap:
        return build(model, UNIGRAM).normalizer.normalize_str(text)
    if model.trim_spaces:
        text = re.sub(" {2,}", " ", text.strip(" "))
    if model.add_prefix and text:
        text = " " + text
    return text.replace(" ", MARK) if model.escape_spaces else text


def token_counts(docs: DataFrame, path: str) -> DataFrame:
    """doc_id and n_tokens of every text, with the file's pieces and scores read as a unigram model.

    Null and empty texts have 0; repeated rows are kept; an empty table gives no rows; other columns are ignored.
    """

    def run(source):
        counter = counter_of(path)
        for b in batches(source):
            n = [counter.count(t or "") for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(n, pa.int64())], names=["doc_id", "n_tokens"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_tokens long")
