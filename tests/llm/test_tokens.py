"""Token counts, token ids, SentencePiece: against the libraries' own results."""

import random
import uuid
import zlib

import numpy as np
from motifspark import _tokenizer_assets
import pytest
import sentencepiece
from tokenizers import Tokenizer

from motifspark.llm import pieces, tokenids
from motifspark.llm.common import shared_dir

PIECES, WORDS = _tokenizer_assets.path("piece_bpe_32k.model"), _tokenizer_assets.path("word_bpe_49k.json")
ODD = [
    "", " ", "  two  spaces ", "a\tb\nc\r\n d", "日本語 テスト 😀😀", "▁x ▁ y", "trail ", " lead", "a" + " " * 40 + "b", "<s> <unk> </s>", "\x00\x01\x7f", "é ́x ＡＢ Ω İ ǅ ﬁ", "ÀÉ×÷ ſ µ ªº don't it's I'LL x1y2 <|endoftext|>x <|STARTOFTEXT|>",
    "a\u0085b c d　e᠎f​g\x1ch\x1di\x0bj\x0ck", "a'b 'S ''s .'s ... --- _a_ 10,000.00 3rd", "word " * 4000, "ABC!! DEF!! Ünïcödé", "x" * 3000,
]


def texts(n=120, seed=5):
    rng = random.Random(seed)
    letters = "etaoinshrdluéüßñÀ ETA.,!?'-$%&0123\n"
    return ODD + ["".join(rng.choices(letters, k=rng.randrange(0, 400))) for _ in range(n)]


def test_sentencepiece_parity():
    e = pieces.PieceEncoder(PIECES)
    reference = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    data = texts()
    for t, (ids, parity, trip) in zip(data, e.encode(data), strict=True):
        mine = np.frombuffer(ids, "<u4").tolist()
        assert mine == reference.encode(t), t[:60]
        assert parity
        assert trip == (e.decode(mine) == t) or t == ""
        if "▁" not in t:
            assert trip and e.decode(mine) == t


def test_unigram_parity(tmp_path):
    """The same pieces as a unigram model file: the rebuilt tokenizer gives the sentencepiece library's ids."""
    from sentencepiece import sentencepiece_model_pb2 as pb

    m = pb.ModelProto()
    with open(PIECES, "rb") as f:
        m.ParseFromString(f.read())
    m.trainer_spec.model_type = 1
    for p in m.pieces:  # small scores, so that the library's single precision is exact
        if p.type == 1:
            p.score = -round(min(-p.score, 2000) ** 0.5) if p.score < 0 else 0
    path = str(tmp_path / "unigram.model")
    with open(path, "wb") as f:
        f.write(m.SerializeToString())
    model = pieces.load(path)
    assert model.kind == pieces.UNIGRAM and model.byte_fallback and model.add_prefix and not model.trim_spaces
    tok, counter = pieces.build(model), pieces.Counter(model)
    tok.encode_special_tokens = True
    data = [t for t in texts() if "▁" not in t]
    for t in data:
        assert counter.count(t) == len(tok.encode(t, add_special_tokens=False).ids), t[:60]
    reference = sentencepiece.SentencePieceProcessor(model_file=path)
    same = sum(counter.count(t) == len(reference.encode(t)) for t in data)
    assert same >= 0.97 * len(data)  # byte runs and ties in single precision aside


def test_counts_match_library():
    model = pieces.load(PIECES)
    tok, counter = pieces.build(model, pieces.UNIGRAM), pieces.Counter(model)
    tok.encode_special_tokens = True
    for t in texts():
        assert counter.count(t) == len(tok.encode(t, add_special_tokens=False).ids), t[:60]


def test_word_encoder_is_exact():
    e, tok = tokenids.WordEncoder(WORDS), Tokenizer.from_file(WORDS)
    data = texts(300)
    for t, ids in zip(data, e.encode(data), strict=True):
        assert np.frombuffer(ids, e.code).tolist() == tok.encode(t, add_special_tokens=False).ids, t[:60]
    assert e.by_part


def test_token_ids_files(spark):
    rows = [(i * 3, t) for i, t in enumerate(texts(60))] + [(None, "null id"), (3, "again"), (3, "again"), (1, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("range", __import__("pyspark").sql.functions.lit(1))
    out = f"{shared_dir(spark)}/ids-{uuid.uuid4().hex}"
    found = tokenids.token_ids(docs, WORDS, out).collect()
    assert len(found) == len(rows)
    tok = Tokenizer.from_file(WORDS)
    want = sorted(((-1 if i is None else i), zlib.crc32(np.asarray(tok.encode(t or "", add_special_tokens=False).ids + [1], "<u4").tobytes())) for i, t in rows)
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.ids_crc32) for r in found) == want
    at = 0
    for r in sorted(found, key=lambda r: r.start):
        assert r.start == at
        at += r.n_tokens
    ids = [(-1 if r.doc_id is None else r.doc_id) for r in sorted(found, key=lambda r: r.start)]
    assert ids == sorted(ids)
    assert tokenids.read_document(spark, out, 3 * ODD.index("ABC!! DEF!! Ünïcödé")).tolist() == [*tok.encode("ABC!! DEF!! Ünïcödé", add_special_tokens=False).ids, 1]
    assert tokenids.read_document(spark, out, 999_999) is None
    block = spark.read.parquet(f"{out}/blocks").first().asDict()
    with pytest.raises(ValueError):
        next(tokenids.frames_of(block, b"another dictionary"))


def test_empty_tables(spark):
    none = spark.createDataFrame([], "doc_id long, text string, extra int")
    assert tokenids.token_ids(none, WORDS, f"{shared_dir(spark)}/ids-{uuid.uuid4().hex}").count() == 0
    assert pieces.token_counts(none, PIECES).count() == 0
    assert pieces.encode_documents(none, PIECES).count() == 0


def test_documents(spark):
    rows = [(i, t) for i, t in enumerate(ODD)] + [(None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    reference = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    for r in pieces.encode_documents(docs, PIECES).collect():
        t = ODD[r.doc_id] if r.doc_id is not None else ""
        assert r.ids == reference.encode(t) and r.n_tokens == len(r.ids) and r.ids_crc32 == zlib.crc32(np.asarray(r.ids, "<u4").tobytes())
    counts = {r.doc_id: r.n_tokens for r in pieces.token_counts(docs, PIECES).collect()}
    assert counts[None] == 0 and counts[0] == 0
