import hashlib
import random
import re
from collections import Counter

import numpy as np

from fuzzgroup.llm import substring_dedup as s

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute(texts, width=35):
    words = [WORD.findall(t or "") for t in texts]
    seen = Counter(tuple(w[i : i + width]) for w in words for i in range(len(w) - width + 1))
    out = []
    for w in words:
        gone = set()
        for i in range(len(w) - width + 1):
            if seen[tuple(w[i : i + width])] > 1:
                gone |= set(range(i, i + width))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out)


def test_as_counting_windows(spark):
    r = random.Random(6)
    vocab = [f"w{i}" for i in range(60)] + ["é", "W1"]
    say = lambda n: [r.choice(vocab) for _ in range(n)]
    shared = [say(n) for n in (34, 35, 36, 60, 200)]
    texts = [" ".join(say(r.randrange(80)) + r.choice(shared) + say(r.randrange(80))) for _ in range(60)]
    texts += [None, "", " \n", "a " * 34, "a " * 35, "a " * 36, "b " * 500, "c d " * 300, "x y z " * 12, "\t".join(shared[4] + shared[4]), texts[0], texts[0]]
    docs = spark.createDataFrame([(i if i % 7 else None, t, 0) for i, t in enumerate(texts)], "doc_id long, text string, row int").repartition(4)
    got = sorted((x.n_words, x.n_removed, x.kept_sha256) for x in s.drop_repeats(docs).collect())
    assert got == brute(texts)
    assert s.drop_repeats(docs.limit(0)).count() == 0


def test_equal_windows_have_equal_anchors():
    r = np.random.default_rng(2)
    margin, longest = s.margins()
    assert s.WINDOW - 2 * margin >= 2 * longest - 1
    for _ in range(200):
        core = r.integers(0, 6, 35).astype(np.uint64)
        keys = []
        for _ in range(4):
            before, after = r.integers(0, 6, r.integers(0, 40)), r.integers(0, 6, r.integers(0, 40))
            h = s.mix(np.concatenate([before.astype(np.uint64), core, after.astype(np.uint64)]) + np.uint64(1))
            key, at, n = s.anchors(h, np.array([0, len(h)]))
            i = np.searchsorted(at, len(before), "right") - 1
            assert at[i] <= len(before) < at[i] + n[i]
            keys.append(key[i])
        assert len(set(keys)) == 1
