import sys
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from tokenizers import Tokenizer

from fuzzgroup.llm import bpe, packing


def test_assignment_fills_every_sequence():
    rng = np.random.default_rng(1)
    for _ in range(50):
        sizes = rng.integers(1, 64, rng.integers(1, 80))
        room = packing.capacities(int(sizes.sum()), 64)
        out = packing.assign(sizes, room)
        assert room.sum() == sizes.sum() == sum(x[2] for x in out)
        fill = defaultdict(list)
        for item, start, n, to, offset in out:
            fill[to].append((offset, n))
        for to, own in fill.items():
            at = 0
            for offset, n in sorted(own):
                assert offset == at
                at += n
            assert at == room[to]


def test_every_id_in_one_piece(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text", "source").unionByName(spark.createDataFrame([(7, None, "x"), (7, None, "x"), (None, "null id", "x")], "doc_id long, text string, source string"))
    tok = Tokenizer.from_file(bpe.WORD_BPE)
    got = packing.pack(docs.withColumnRenamed("source", "length")).collect()
    seqs, by_doc = defaultdict(list), defaultdict(list)
    for r in got:
        assert zlib.crc32(r.ids) == r.ids_crc32 and len(r.ids) == 4 * r.length
        seqs[r.sequence_id].append(r)
        by_doc[r.doc_id].append(r)
    padding = 0
    for own in seqs.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
        padding += 0 if at & (at - 1) == 0 else 2048 - at
    assert padding == 0
    for r in docs.where("doc_id is not null and doc_id <> 7").limit(40).collect():
        ids = [*tok.encode(r.text, add_special_tokens=False).ids, 1]
        own = sorted(by_doc[r.doc_id], key=lambda x: x.start)
        assert b"".join(x.ids for x in own) == np.array(ids, "<u4").tobytes()
        assert {x.doc_tokens for x in own} == {len(ids)}


def test_cost_is_balanced():
    """Sequences of a pool cost nearly alike, and far more so than if pieces were put in as they come."""
    rng = np.random.default_rng(3)
    sizes = rng.integers(1, 1024, 4000)
    room = packing.capacities(int(sizes.sum()), 2048)

    def costs(out):
        total = np.zeros(len(room))
        for _, _, n, to, _ in out:
            total[to] += n + n * n / 1024
        return total[room == 2048]

    def in_order():
        to, left = 0, int(room[0])
        for item, n in enumerate(sizes.tolist()):
            while n:
                put = min(n, left)
                yield item, 0, put, to, 0
                n, left = n - put, left - put
                if not left and to + 1 < len(room):
                    to, left = to + 1, int(room[to + 1])

    balanced, plain = costs(packing.assign(sizes, room)), costs(in_order())
    assert balanced.std() < 0.5 * plain.std() and balanced.max() < plain.max()


def test_no_rows(spark):
    assert packing.pack(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_worker_remembers_little():
    """What a packing worker keeps stays small over many different chunks, and ids stay right once nothing more is remembered."""
    c = bpe.coder(bpe.WORD_BPE, False, packing.REMEMBERED, packing.PARTS)
    c.coded(pa.array([" ".join(f"{k:x}q{k * 7 % 1000}" for k in range(260_000))]), False)
    held = sum(sys.getsizeof(x) + sum(map(sys.getsizeof, (y, *y))) for own in (c.at, c.known) for x, y in own.items())
    assert len(c.at) <= packing.REMEMBERED and held < 80 << 20
    text = "9c3fq913 never seen zyxw0 9c3fq913"
    ids, to, _, _ = c.coded(pa.array([text, text]), False)
    own = Tokenizer.from_file(bpe.WORD_BPE).encode(text, add_special_tokens=False).ids
    assert ids.tolist() == own * 2 and to.tolist() == [0, len(own), 2 * len(own)]
