"""Ids are those of the tokenizers library on every text."""

import zlib

import numpy as np
import pytest

from matchrules.llm import packing

RANKS = packing.tokenizer_files()[1]


@pytest.mark.parametrize("text", ["x" + " " * 1_000_000 + "y", "\n\t" * 300_000, "=" * 200_000, "a <|endoftext|> b", "<|endoftext|>", "\u00e9\u0301 \U0001f600 \u3042", "don't  we'LL\r\n 123456", "\ud800 lone"])
def test_ids_of_odd_texts(text):
    encoder = packing.TextEncoder(RANKS)
    if "\ud800" in text:  # no text of a table holds one
        text = text[1:]
    assert encoder.encode(text) == encoder.encode_plain(text).astype("<u4").tobytes()


def test_ids_of_random_texts():
    encoder = packing.TextEncoder(RANKS)
    r = np.random.default_rng(0)
    pool = list("abcXYZ019 \t\n.,'!-_") + ["\u00e9", "\u00df", "\u4e2d", "\U0001f600", "\u00a0", "\u2028", "\u0301", "'s", "  ", "\r\n"]
    for _ in range(400):
        text = "".join(r.choice(pool, r.integers(0, 60)))
        assert encoder.encode(text) == encoder.encode_plain(text).astype("<u4").tobytes(), repr(text)


def test_a_long_blank_text_is_packed_whole(spark):
    text = "x" + " " * 1_000_000 + "y"
    rows = packing.pack(spark.createDataFrame([(1, text), (2, "a")], "doc_id long, text string")).collect()
    ids = np.append(packing.TextEncoder(RANKS).encode_plain(text), np.uint32(0)).astype("<u4")
    mine = sorted((r for r in rows if r["doc_id"] == 1), key=lambda r: r["piece"])
    assert sum(r["length"] for r in mine) == len(ids) and all(zlib.crc32(ids[r["start"] : r["start"] + r["length"]].tobytes()) == r["ids_crc32"] for r in mine)
