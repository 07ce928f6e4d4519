import random
import zlib

import numpy as np
from keyloom import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from keyloom.llm import token_store as t
from keyloom.llm.common import workspace

PATH = _tokenizer_assets.path("byte_bpe_50k.json")


def test_perfect_hash():
    keys = np.unique(np.random.default_rng(0).integers(-(1 << 62), 1 << 62, 20_000))
    hashes = t.key_hashes(keys, np.zeros(len(keys), np.int64))
    table = t.PerfectHash.build(hashes)
    assert sorted(table.slot(hashes).tolist()) == list(range(len(keys)))
    assert len(t.PerfectHash.build(hashes[:0]).slot(hashes[:3])) == 3
    with pytest.raises(ValueError):
        t.PerfectHash.build(np.array([5, 5], np.uint64))


def test_encoder_is_the_library():
    rng = random.Random(5)
    alphabet = "ab      'sStTdD\n\n\t\r\x0b\x1c\x85\xa0 12é٣Ⅷ中!?.,_- 　ªß😀"
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(4000)]
    texts += ["x y.\nB z,\nC\nD, e.\n\nF", "a<|endoftext|>b", "tail ", " head", "\n", "w.\r\nq"]
    encoder = t.MemoEncoder(PATH, kept=500)
    want = [np.array(e.ids, "<u2").tobytes() for e in Tokenizer.from_file(PATH).encode_batch(texts, add_special_tokens=False)]
    for a in range(0, len(texts), 700):
        assert encoder.encode(texts[a : a + 700]) == want[a : a + 700]


@pytest.mark.parametrize("shard_bytes", [64 << 20, 2000])
def test_store(spark, docs, nasty, shard_bytes):
    manifest = t.write_store(docs, workspace(spark, "t"), PATH, shard_bytes=shard_bytes)
    rows = t.read_store(manifest).collect()
    library = Tokenizer.from_file(PATH)
    want = []
    for i, text in nasty:
        ids = np.array([*library.encode(text or "", add_special_tokens=False).ids, 0], "<u4")
        want.append((i, len(ids), zlib.crc32(ids.tobytes())))
    assert sorted(((r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in rows), key=str) == sorted(want, key=str)
    at = 0
    for r in sorted(rows, key=lambda r: r["start"]):
        assert r["start"] == at
        at += r["n_tokens"]
    ordered = [r["doc_id"] for r in sorted(rows, key=lambda r: r["start"])]
    assert ordered == sorted(ordered, key=lambda x: (x is not None, x or 0))


def test_access_by_key(spark, docs):
    manifest = t.write_store(docs, workspace(spark, "t"), PATH).collect()
    readers = [t.ShardReader(r["path"]) for r in manifest]
    found = [x for r in readers if (x := r.ids(8)) is not None]
    assert len(found) == 1 and found[0].tolist() == [*Tokenizer.from_file(PATH).encode("123 456").ids, 0]
    assert sum(r.ids(9, repeat) is not None for r in readers for repeat in (0, 1, 2)) == 2
    assert all(r.ids(123_456_789) is None for r in readers)


def test_empty(spark, none):
    assert t.read_store(t.write_store(none, workspace(spark, "t"), PATH)).count() == 0
