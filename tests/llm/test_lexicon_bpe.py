import gc
import hashlib
import random
import tracemalloc

import numpy as np
from keyloom import _tokenizer_assets
from tokenizers import Tokenizer

from keyloom.llm import lexicon_bpe as x

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def test_automaton_is_minimal_and_numbers_words(tmp_path):
    words = [b"a", b"an", b"and", b"band", b"hand", b"hen", b"stand", b"the", b"then"]
    x.Lexicon.build({w: [i, i + 1] for i, w in enumerate(words)}).save(str(tmp_path / "lexicon"))
    lexicon = x.Lexicon.load(str(tmp_path / "lexicon"))
    assert lexicon.numbers([*words, b"", b"th", b"thenx", b"zzz"]).tolist() == [*range(len(words)), -1, -1, -1, -1]
    assert lexicon.ids_of(3).tolist() == [3, 4]
    assert len(lexicon.final) == 13  # shared suffixes: "and" hangs on b, h and st alike
    assert x.Lexicon.build({}).numbers([b"a"]).tolist() == [-1]


def test_merging():
    merger, rng = x.Merger(PATH), random.Random(2)
    words = ["".join(rng.choice("abcdehilnorstü7") for _ in range(rng.randint(1, 70))).encode() for _ in range(600)]
    library = Tokenizer.from_file(PATH)
    many = merger.many(words)
    for w, ids in zip(words, many):
        assert ids == merger.ids(w)
    plain = [w for w in words if w.isalpha()]
    assert [merger.ids(w) for w in plain] == [e.ids for e in library.encode_batch([w.decode() for w in plain], add_special_tokens=False)]


def test_texts_are_the_librarys(tmp_path):
    rng = random.Random(6)
    alphabet = "ab 'sStTdDyz\n\t\r\x0b\x1c\x85\xa0 12é٣Ⅷ中!?_- 　ª́ßΣİſ😀Å"
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(4000)]
    texts += ["a<|endoftext|>b", "<|startoftext|>", "don't we'll", "x" * 500, "ΑΣ ΑΣΑ", ""]
    bpe, library = x.LexiconBpe(x.Lexicon.build({b"the": [1]} and {b"ab": x.Merger(PATH).ids(b"ab")}), PATH, kept=200), Tokenizer.from_file(PATH)
    for a in range(0, len(texts), 500):
        part = texts[a : a + 500]
        for t, (ids, shown) in zip(part, bpe.encode(part)):
            want = library.encode(t, add_special_tokens=False).ids
            assert ids == np.array(want, "<u4").tobytes()
            assert shown.decode() == library.decode(want, skip_special_tokens=False) == bpe.decode(want)


def test_columns(docs, nasty, none):
    lexicon = x.compile_lexicon(docs, PATH)
    rows = x.encode_columns(docs, PATH, lexicon, ids=True).collect()
    library, want = Tokenizer.from_file(PATH), []
    for i, t in nasty:
        ids = library.encode(t or "", add_special_tokens=False).ids
        want.append((str(i), len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest(), ids))
    assert sorted((str(r["doc_id"]), r["n_tokens"], r["ids_sha256"], r["decoded_sha256"], r["token_ids"]) for r in rows) == sorted(want)
    assert x.encode_columns(none, PATH, x.compile_lexicon(none, PATH)).count() == 0


def test_a_kept_piece_takes_little_memory():
    """Workers keep the ids of pieces met before and nothing else of them; the library's part holds no vocabulary."""
    rng = random.Random(4)
    texts = [" ".join("".join(rng.choice("abcdefghiklmnoprstuvw") for _ in range(9)) for _ in range(1000)) for _ in range(40)]
    bpe = x.LexiconBpe(x.Lexicon.build({b"the": x.Merger(PATH).ids(b"the")}), PATH)
    assert bpe.cutter.tokenizer.get_vocab_size() == 0
    bpe.encode(texts[:2])
    tracemalloc.start()
    bpe.encode(texts[2:])
    gc.collect()
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert held / 38_000 < 170
