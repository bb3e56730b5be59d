import random
import re

from fuzzgroup.llm import jaccard_join as j
from tests.llm.test_exact_dedup import lower

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(t):
    w = WORD.findall(lower(t))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def classes(rows):
    """doc_id: (shingles, least doc_id of the component), by all pairs."""
    sets = [(i, shingles(t)) for i, t in rows]
    top = list(range(len(sets)))

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= 80 * len(x | y):
                top[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(sets):
        if i is not None:
            least[find(k)] = min(i, least.get(find(k), i))
    return {i: (len(s), least.get(find(k))) for k, (i, s) in enumerate(sets)}


def near_copies(rng, groups, size, words, edits):
    vocab = [f"w{k}" for k in range(400)]
    out = []
    for _ in range(groups):
        base = [rng.choice(vocab) for _ in range(rng.choice(words))]
        for _ in range(rng.choice(size)):
            w = list(base)
            for _ in range(rng.randrange(edits)):
                w[rng.randrange(len(w))] = rng.choice(vocab)
            out.append(" ".join(w))
    return out


def test_as_all_pairs(spark):
    rng = random.Random(8)
    body = near_copies(rng, 12, (2, 5, 30), (8, 40, 110, 160), 6) + near_copies(rng, 1, (120,), (150,), 9)
    body += [None, "", " \n", "a b", "A b", "a b c", body[0].upper(), body[0]]
    rng.shuffle(body)
    rows = [(k * 3 + 1, t) for k, t in enumerate(body)]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, n long")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in j.near_duplicates(docs).collect()}
    assert got == classes(rows)


def test_null_and_repeated_ids(spark, tmp_path):
    rows = [(None, "a b c d e f"), (None, "a b c d e f"), (4, "a b c d e f"), (4, "x y z"), (None, "q r s t u")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r.doc_id, r.n_shingles, r.component_id) for r in j.near_duplicates(docs).collect()), key=str)
    assert got == sorted([(None, 2, 4), (None, 2, 4), (4, 2, 4), (4, 1, 4), (None, 1, None)], key=str)
    docs.write.parquet(str(tmp_path / "d"))
    kept = j.keep_one(spark.read.parquet(str(tmp_path / "d"))).collect()
    assert sorted(map(str, kept)) == sorted(map(str, spark.createDataFrame([rows[2], rows[3], rows[4]], "doc_id long, text string").collect()))


def test_no_rows(spark):
    assert j.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0
