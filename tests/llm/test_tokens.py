import io
import random
import zlib

import numpy as np
from routegrid import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from routegrid.llm import token_counts, token_shards
from routegrid.llm.sstable import Reader, Writer
from routegrid.llm.units import UnitEncoder, split_units

from .helpers import docs_of, frame, rows_of

NASTY = ["", " ", "\n", "a  b", " a", "a ", "a\nb", "a\n\nb", "a \n b", "x y z", "tab\tand space", "don't we'll <|endoftext|> no", "a<|endoftext|>b c", "日本語 テキスト 漢字", "é́ ü", "\x1c a \x1cb", "  wide", "1 22 333", "#$% ^&", "z" * 5000, "emoji 😀 👍🏽 x", "\r\n mixed\r\nline", "\u0085next\u0085 line"]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_units_encode_as_the_whole_text(library):
    rng = random.Random(5)
    alphabet = ["a", "Bc", " ", " ", "\n", "\t", "é", "1", ".", "'s", "<|endoftext|>", " ", "語", "\x1d"]
    texts = NASTY + ["".join(rng.choice(alphabet) for _ in range(rng.randrange(40))) for _ in range(2000)]
    coder = UnitEncoder(_tokenizer_assets.path("byte_bpe_50k.json"), ids=True, capacity=50)
    assert all("".join(split_units(t)) == t for t in texts)
    for text, ids in zip(texts, coder.encode(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == library.encode(text, add_special_tokens=False).ids, text


def test_counts(spark, library):
    found = rows_of(token_counts.count_tokens(docs_of(spark)))
    for row in docs_of(spark).collect():
        n = len(library.encode(row["text"], add_special_tokens=False).ids)
        assert found[row["doc_id"]][1:] == (len(row["text"].encode()), n, n > 1024)
    edge = rows_of(token_counts.count_tokens(frame(spark, [*NASTY, None]).withColumnRenamed("lang", "n_tokens")))
    assert edge[len(NASTY)][1:] == (0, 0, False) and len(edge) == len(NASTY) + 1
    assert token_counts.count_tokens(frame(spark, [])).count() == 0


def test_counts_with_other_vocabularies(spark):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    words = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    docs = frame(spark, NASTY)
    for r in token_counts.count_tokens(docs, "piece_bpe_32k.model").collect():
        assert r["n_tokens"] == len(model.encode(NASTY[r["doc_id"]]))
    for r in token_counts.count_tokens(docs, "word_bpe_49k.json").collect():
        assert r["n_tokens"] == len(words.encode(NASTY[r["doc_id"]], add_special_tokens=False).ids)


def test_shards_round_trip(spark, library):
    docs = docs_of(spark)
    manifest = token_shards.write_shards(docs)
    found = token_shards.read_shards(manifest).orderBy("doc_id").collect()
    start = 0
    for row, got in zip(docs.orderBy("doc_id").collect(), found, strict=True):
        ids = np.array([*library.encode(row["text"], add_special_tokens=False).ids, 0], "<u4")
        assert got[:4] == (row["doc_id"], start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    asked = [3, 77, 199, 5000, None]
    got = {r["doc_id"]: r["ids"] for r in token_shards.lookup(spark, manifest, asked).collect()}
    assert set(got) == {3, 77, 199}
    text = docs.where("doc_id = 77").first()["text"]
    assert got[77] == [*library.encode(text, add_special_tokens=False).ids, 0]


def test_shards_of_odd_tables(spark):
    odd = frame(spark, ["b", None, "NULL-ID", ""]).union(frame(spark, ["b"]))
    found = token_shards.read_shards(token_shards.write_shards(odd)).orderBy("start").collect()
    assert [(r[0], r[2]) for r in found] == [(None, 1), (0, 2), (0, 2), (1, 1), (3, 1)]
    assert token_shards.read_shards(token_shards.write_shards(frame(spark, []))).count() == 0


def test_sorted_table_lookup():
    sink = io.BytesIO()
    out = Writer(sink, block_bytes=300)
    keys = sorted({b"key%05d" % (i * 7 % 1000) for i in range(600)} | {b"a", b"a-very-long-key" * 20})
    for k in keys:
        out.add(k, k[::-1], 1)
    out.add(keys[-1], b"again", 1)
    out.close()
    table = Reader(sink)
    assert len(table.index) > 3 and table.n_keys == len(keys) + 1 and table.weight == len(keys) + 1
    assert [k for k, _ in table.items()] == [*keys, keys[-1]]
    assert all(table.get(k)[0] == k[::-1] for k in keys) and table.get(keys[-1]) == [keys[-1][::-1], b"again"]
    assert not any(table.get(b"no%d" % i) for i in range(500))
    assert sum(table.may_hold(b"no%d" % i) for i in range(5000)) < 250
    with pytest.raises(ValueError):
        out.add(b"0", b"")
    with pytest.raises(ValueError):
        Reader(io.BytesIO(sink.getvalue()[:-9] + b"x" * 9))
