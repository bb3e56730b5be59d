import hashlib
import random

import numpy as np
import pyarrow as pa
from tokenizers import Tokenizer

from fuzzgroup.llm import bpe


def brute(tok, text):
    ids = tok.encode(text or "", add_special_tokens=False).ids
    said = tok.decode(ids, skip_special_tokens=False)
    return len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(said.encode()).hexdigest()


def odd_texts(seed=3):
    rng = random.Random(seed)
    bits = ["<|endoftext|>", "a<|startoftext|>b", "it's", "I'LL", "１２", "é", "́x", "Σας", "İ", "\xa0x", "a\x1cb", "ﬁ", "你好", "🙂", "!!??", "1234", "x y", "ẞ", " ", "\n", "the", "\t"]
    out = ["".join(rng.choice(bits) for _ in range(rng.randrange(30))) for _ in range(60)]
    for alphabet in ("ab", "ththeing", "é我x", "!?.,-", "a", "0123456789"):
        out.append("".join(rng.choice(alphabet) for _ in range(rng.randrange(2100, 9000))) + "'s <|endoftext|>")
    out.append(" ".join(["word"] * 20000) + " " + "qz" * 6000 + " tail " + "é" * 5000)
    return [None, "", " \n", *out]


def test_every_text_as_the_library_does(spark):
    rows = [(i, t, "x") for i, t in enumerate(odd_texts())] + [(0, "again", "x"), (0, "again", "x"), (None, "no id", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_tokens string")
    tok = Tokenizer.from_file(bpe.WORD_BPE)
    got = bpe.encode_texts(docs)
    assert sorted(map(tuple, got.select("n_tokens", "ids_sha256", "decoded_sha256").collect())) == sorted(brute(tok, t) for _, t, _ in rows)
    back = bpe.decode_ids(got)
    assert sorted(hashlib.sha256(r.text.encode()).hexdigest() for r in back.collect()) == sorted(brute(tok, t)[2] for _, t, _ in rows)


def test_no_rows(spark):
    assert bpe.encode_texts(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_other_tokenizer(spark):
    from fuzzgroup import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    docs = spark.createDataFrame([(1, "Two  spaces, é and\nlines"), (2, None)], "doc_id long, text string")
    got = {r.doc_id: r.text for r in bpe.decode_ids(bpe.encode_texts(docs, path), path).collect()}
    assert got == {1: "Two  spaces, é and\nlines", 2: ""}


def test_a_coder_of_ids_alone_remembers_no_decoded_forms(monkeypatch):
    import numpy as np
    import pyarrow as pa

    from fuzzgroup.llm import bpe

    monkeypatch.setattr(bpe, "PARTS", 3)
    words = "Some, words' don't it's 12 naïve Ünder ÆON 日本語 <|endoftext|> x" + "y" * 3000
    column = pa.array([words, "", words * 3], pa.large_string())
    lean, full = bpe.Coder(bpe.WORD_BPE, False), bpe.Coder(bpe.WORD_BPE)
    for _ in range(2):
        assert all(np.array_equal(a, b) for a, b in zip(lean.coded(column, False)[:2], full.coded(column)[:2]))
    assert len(lean.known) <= 3 and not any(said for held in (lean.at, lean.known) for _, said in held.values())


def test_chunks_are_cut_by_batches():
    """Pieces of plain chunks are cut all at once, as the library cuts them; words that differ in their signs alone share what is remembered."""
    tok = Tokenizer.from_file(bpe.WORD_BPE)
    rows = ["it'", "s 'S 're'll", "!'s ''t a'b'd I'M we'Ve l' 'l 'sé", "ÀÞß×÷ÿ Éx9!! 10,000.5", "a<|endoftext|>b's <| x", "Ж's 日本!! café", "", "y" * 49 + "'s", "'" * 50, "o'" * 24]
    c = bpe.Coder(bpe.WORD_BPE)
    for _ in range(2):
        for row, (ids, said) in zip(rows, c.encode([x.encode() for x in rows])):
            want = tok.encode(row, add_special_tokens=False).ids
            assert np.frombuffer(ids, "<u4").tolist() == want and said.decode() == tok.decode(want, skip_special_tokens=False)
    c, words = bpe.Coder(bpe.WORD_BPE), [f"{a}{b}o" for a in "bcdfg" for b in ("é", "ain", "u")]
    signs = [f"{w}{s}" for w in words for s in ("", ",", ".", "!!")] + [w.upper() for w in words]
    c.coded(pa.array([" ".join(signs)]))
    assert len(c.known) == len(words) + 3 and len(c.at) == 0


def test_names_alone_are_not_trusted(monkeypatch):
    """With one name for all words, ids are still those of each word's bytes."""
    monkeypatch.setattr(bpe.Naming, "words", lambda self, buf, starts, ends, lower=False: np.full(len(starts), 7, np.uint64))
    c = bpe.Coder(bpe.WORD_BPE)
    tok = Tokenizer.from_file(bpe.WORD_BPE)
    for rows in (["once"], ["upon"], ["upon a time, once", "upon Ж time"]):
        for row, (ids, _) in zip(rows, c.encode([x.encode() for x in rows])):
            assert np.frombuffer(ids, "<u4").tolist() == tok.encode(row, add_special_tokens=False).ids
