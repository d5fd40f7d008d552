"""Ids of texts against the tokenizers library, and the range coder's round trips and sizes."""

import random

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from planpress.llm import pieces, rangecoder, tokens


@pytest.fixture(scope="module")
def encoder():
    from planpress import _tokenizer_assets

    return pieces.PieceEncoder(_tokenizer_assets.path("byte_bpe_50k.json"))


def same_as_library(encoder, texts):
    ids, sizes = encoder.encode(pa.array(texts, pa.string()), 0)
    at = 0
    for text, n in zip(texts, sizes.tolist(), strict=True):
        want = encoder.library.encode(text or "", add_special_tokens=False).ids
        assert ids[at : at + n].tolist() == [*want, 0], repr(text)
        at += n
    assert at == len(ids)


def test_ids_of_odd_texts(encoder):
    rng = random.Random(5)
    parts = [*"ab '’\n\t\r\x0b 1٣é—.,!  stdmrevlS　你́²½Ⅷ\0", "'s", "'ll", "'re", "'ve", " '", "''", "<|endoftext|>", "\U0001f600"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(25))) for _ in range(6000)]
    for at in range(0, len(texts), 250):
        same_as_library(encoder, [*texts[at : at + 250], None, ""])


def test_ids_of_documents(encoder, tiny):
    same_as_library(encoder, pq.read_table(f"{tiny}/documents.parquet")["text"].to_pylist())


def test_very_long_text(encoder, monkeypatch):
    monkeypatch.setattr(tokens, "STRETCH", 50)
    text = "Some words, 12 of them;  and\n\nmore 's it's here " * 40 + "x" * 300
    ids, sizes = tokens._encoded(encoder, pa.array([text]))
    assert ids.tolist() == [*encoder.library.encode(text, add_special_tokens=False).ids, 0] and sizes.tolist() == [len(ids)]
    batch = pa.record_batch({"doc_id": [1, 2, 3, 4, 5], "text": [None, "a" * 30, "b" * 30, "c" * 90, ""]})
    assert list(tokens._stretches(batch)) == [(0, 2), (2, 3), (3, 4), (4, 5)]


def test_blocks_come_back():
    rng = np.random.default_rng(3)
    for n in (0, 1, 2, 3, 5, 100, 511, 512, 513, 2000, 30000):
        for ids in (rng.integers(0, 65536, n), rng.integers(0, 3, n), np.zeros(n), np.full(n, 65535), np.arange(n) % 700):
            assert (rangecoder.decode_block(rangecoder.encode_block(ids.astype(np.uint16))) == ids).all()


def test_smaller_than_order_zero(encoder):
    """Real ids take less than a static table of their counts would, whose own size isn't even counted."""
    texts = pq.read_table("/root/testdata/sf0.1/documents.parquet")["text"].combine_chunks().slice(0, 800)
    ids, _ = encoder.encode(texts, 0)
    share = np.bincount(ids)[np.unique(ids)] / len(ids)
    static = -(share * np.log2(share)).sum()
    coded = [rangecoder.encode_block(ids[at : at + tokens.BLOCK]) for at in range(0, len(ids), tokens.BLOCK)]
    assert 8 * sum(map(len, coded)) / len(ids) < static - 0.3
    assert (np.concatenate([rangecoder.decode_block(c) for c in coded]) == ids).all()


def test_damage_is_noticed(tmp_path):
    from planpress.llm.warc import open_store

    store, _ = open_store(str(tmp_path))
    file = tmp_path / "x.ids"
    writer = tokens.IdWriter(store, str(file), 1000)
    ids = np.arange(5000, dtype=np.uint16) * 13
    writer.add([1, None, 7], np.array([10, 4000, 990]), ids)
    assert writer.close() == 5000
    read = list(tokens.read_ids(str(file)))
    assert [d for d, _ in read] == [1, None, 7] and (np.concatenate([x for _, x in read]) == ids).all()
    data = bytearray(file.read_bytes())
    for place in (12, 200):
        broken = bytearray(data)
        broken[place] ^= 1
        file.write_bytes(bytes(broken))
        with pytest.raises(ValueError):
            list(tokens.read_ids(str(file)))
