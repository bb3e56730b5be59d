"""Interpolated modified Kneser-Ney language model over words, for perplexity.

Spark counts words first and numbers them, frequent ones first; with these numbers it counts all runs of `order` tokens of the
training texts. Runs are dealt by the token before their last one, which all their endings and contexts share, so that a
reducer derives every level of its part of the model at once: the highest level has raw counts, lower ones counts of distinct
predecessors (raw ones after the beginning of a text, before which nothing stands), and the last level is uniform over the V known
tokens and one unknown. Three discounts a level come from the counts of counts. Reducers write sorted hash arrays into
the shared folder; workers map those files into memory to score whole texts.
"""

from __future__ import annotations

import io
import os
import uuid
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Naming, joined_names, load, mix, pieces, shared_dir, text_buffer, texts, word_spans

#: The name of the end of a text, which is a token.
END = np.uint64(0x1D8E4E27C47D124F)
#: Ids that stand for no token and for the beginning of a text (only ever a context); those of words follow.
NONE, BEGIN, FIRST = 0, 1, 2
#: Training tokens of a part of the model, and tokens that a task holds before it passes them on.
SHARD, HELD = 1 << 22, 1 << 21
#: Counts from which on a count is kept apart from the byte array, and figures that have no place in a packed row.
BYTE, WIDE = 255, 1 << 16


def tokens(column: pa.Array, naming: Naming) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct names of all tokens, ends included, the place of each token among them, and the offsets of the rows."""
    buf, offs = text_buffer(column)
    starts, ends, before = word_spans(buf, offs)
    n = len(offs) - 1
    to = before + np.arange(n + 1)
    w = np.empty(to[-1], np.uint64)
    last = to[1:] - 1
    w[last] = END
    rest = np.ones(len(w), bool)
    rest[last] = False
    w[rest] = naming.words(buf, starts, ends, lower=True)
    key, which = np.unique(w, return_inverse=True)
    return key, which, to


def columns(w: np.ndarray, to: np.ndarray, order: int) -> list[np.ndarray]:
    """The token before each, each token, and the `order` - 2 tokens before those."""
    out = [w]
    for k in range(1, order):
        x = np.empty_like(w)
        x[1:] = out[-1][:-1]
        x[to[:-1][np.diff(to) > 0]] = BEGIN if k == 1 else NONE
        out.append(x)
    return [out[1], out[0], *out[2:]]


def pair(u: np.ndarray, w: np.ndarray) -> np.ndarray:
    """A fingerprint of two neighbours; of ids under 2**32 no two pairs share one."""
    return mix((u.astype(np.uint64) << np.uint64(32)) + w.astype(np.uint64))


def context(u: np.ndarray) -> np.ndarray:
    return mix(u.astype(np.uint64) + np.uint64(0x2545F4914F6CDD1D))


def longer(h: np.ndarray, x: np.ndarray) -> np.ndarray:
    """A fingerprint of a run with one more token before it."""
    return joined_names(h, x.astype(np.uint64))


def shard_of(u: np.ndarray, p: np.ndarray, common: np.ndarray, shards: int) -> np.ndarray:
    """By the token before the last; runs after a very common one, by their last two (p)."""
    return (np.where(np.isin(u, common), p, context(u)) % np.uint64(shards)).astype(np.int64)


def summed(key: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Distinct keys in order, where each is first found, and the sums of values over it."""
    by = np.argsort(key, kind="stable")
    k = key[by]
    begin = heads(k)
    return k[begin], by[begin], [np.add.reduceat(v[by], begin) if len(begin) else v[:0] for v in values]


def heads(*cols: np.ndarray) -> np.ndarray:
    """Where rows of sorted columns differ from the row before."""
    new = np.zeros(len(cols[0]), bool)
    new[:1] = True
    for c in cols:
        new[1:] |= c[1:] != c[:-1]
    return np.flatnonzero(new)


def sorted_rows(cols: list[np.ndarray], c: np.ndarray | None = None) -> tuple[list[np.ndarray], np.ndarray]:
    """The distinct rows of columns of ids in order, and how often each occurs (or the sum of c over it)."""
    bits, packed, room = [max(1, int(x.max(initial=0)).bit_length()) for x in cols], [], 0
    for x, b in zip(cols, bits):  # as few numbers as the columns fit into
        if room >= b:
            packed[-1] <<= np.uint64(b)
            packed[-1] |= x.astype(np.uint64)
            room -= b
        else:
            packed.append(x.astype(np.uint64))
            room = 64 - b
    if len(packed) == 1 and c is None:
        run = np.sort(packed[0])
        begin = heads(run)
        run, out = run[begin], []
        for b in bits[::-1]:
            out.append((run & np.uint64((1 << b) - 1)).astype(np.uint32))
            run = run >> np.uint64(b)
        return out[::-1], np.diff(np.append(begin, len(cols[0])))
    by = np.argsort(packed[0], kind="stable") if len(packed) == 1 else np.lexsort(packed[::-1])
    begin = heads(*(x[by] for x in packed))
    n = np.diff(np.append(begin, len(by))) if c is None else np.add.reduceat(c[by], begin) if len(begin) else c[:0]
    by = by[begin]
    return [x[by] for x in cols], n


def store(path: str, **arrays: np.ndarray) -> None:
    """One file of an array each, whole or not there at all."""
    for name, x in arrays.items():
        body = io.BytesIO()
        np.save(body, x)
        if "://" in path:
            from pyarrow import fs

            system, at = fs.FileSystem.from_uri(path)
            system.create_dir(at, recursive=True)
            with system.open_output_stream(f"{at}/{name}.npy") as out:
                out.write(body.getbuffer())
        else:
            os.makedirs(path, exist_ok=True)
            own = f"{path}/.{name}-{uuid.uuid4().hex}"
            with open(own, "wb") as out:
                out.write(body.getbuffer())
            os.replace(own, f"{path}/{name}.npy")


def placed(h: np.ndarray) -> dict[str, np.ndarray]:
    """Of sorted hashes: where each bucket of about ten begins, and the 32 bits that tell those of a bucket apart."""
    bits = max(0, (len(h) // 16).bit_length())
    bucket = (h >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(h), np.int64)
    to = np.searchsorted(bucket, np.arange((1 << bits) + 1)).astype(np.uint32 if len(h) < 1 << 32 else np.uint64)
    return {"to": to, "print": ((h << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32)}


def counts(c: np.ndarray) -> dict[str, np.ndarray]:
    big = np.flatnonzero(c >= BYTE)
    return {"count": np.minimum(c, BYTE).astype(np.uint8), "big": big.astype(np.int64), "many": c[big]}


def coded(*cols: np.ndarray) -> dict[str, np.ndarray]:
    """Columns of up to eight numbers as the distinct rows and the place of each among them."""
    rows, wide = np.stack(cols, axis=1), np.flatnonzero(np.any([c >= WIDE for c in cols], axis=0))
    packed = np.zeros(len(rows), "V16")
    body = packed.view("<u2").reshape(len(rows), 8)
    body[:, : rows.shape[1]] = np.minimum(rows, WIDE - 1)
    halves = packed.view("<u8").reshape(len(rows), 2)
    by = np.lexsort((halves[:, 0], halves[:, 1]))
    new = np.ones(len(by), bool)
    new[1:] = (halves[by[1:]] != halves[by[:-1]]).any(axis=1)
    code = np.empty(len(rows), np.int64)
    code[by] = np.cumsum(new) - 1
    few = rows[by[new]]
    code[wide] = len(few) + np.arange(len(wide))
    few = np.concatenate([few, rows[wide]])
    return {"code": code.astype(np.uint16 if len(few) <= WIDE else np.uint32), "rows": few}


def squeezed(*arrays: np.ndarray) -> bytes:
    """Arrays end to end, their bytes of a like weight together, compressed."""
    return pa.compress(b"".join(np.ascontiguousarray(np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1).T).tobytes() for a in arrays), "zstd", asbytes=True)


def expanded(body: bytes, n: int, *kinds: str) -> list[np.ndarray]:
    """The arrays of `n` values each that squeezed() was given."""
    widths = [np.dtype(k).itemsize for k in kinds]
    raw, at, out = np.frombuffer(pa.decompress(body, n * sum(widths), "zstd", asbytes=True), np.uint8), 0, []
    for kind, width in zip(kinds, widths):
        out.append(np.ascontiguousarray(raw[at : at + n * width].reshape(width, n).T).view(kind).reshape(n))
        at += n * width
    return out


def steps(x: np.ndarray) -> np.ndarray:
    """Differences of neighbours, to be added up again."""
    return np.diff(x, prepend=x[:1] * 0)


@cache
def mapped(path: str) -> np.ndarray:
    """A stored array, mapped into memory; from a folder that is not mounted, read into it."""
    if "://" in path:
        from pyarrow import fs

        system, at = fs.FileSystem.from_uri(path)
        return np.load(io.BytesIO(system.open_input_stream(at).read()))
    return np.load(path, mmap_mode="r")


@cache
def there(table: str, name: str = "to") -> bool:
    """Whether a table was written; parts of the model that nothing was dealt to have none."""
    try:
        mapped(f"{table}/{name}.npy")
    except FileNotFoundError:
        return False
    return True


def folder(spark, name: str) -> str:
    """A new place in the shared folder, as a plain path where that is mounted."""
    at = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    if at.startswith("file:"):
        return "/" + at[5:].lstrip("/")
    return at


def discounts(n: list[int]) -> list[float]:
    """What modified Kneser-Ney takes off counts of one, two and more, given how many counts are 1, 2, 3 and 4."""
    n1, n2, n3, n4 = n
    y = n1 / (n1 + 2 * n2) if n1 else 0.0
    out = []
    for k, (a, b) in enumerate(((n1, n2), (n2, n3), (n3, n4)), 1):
        out.append(min(float(k), max(0.0, k - (k + 1) * y * b / a)) if a else 0.5 * (n1 > 0))
    return out


def off(c: np.ndarray, d: list[float]) -> np.ndarray:
    return np.array([0.0, *d])[np.minimum(c, 3)]


def places(table: str, q: np.ndarray) -> np.ndarray:
    """Where each hash stands in a table, -1 for those that do not.

    A hash is told by its bucket and 32 bits, so that one that is not there is taken for another with odds of about 16 / 2**32."""
    to, print_ = mapped(f"{table}/to.npy"), mapped(f"{table}/print.npy")
    bits = (len(to) - 1).bit_length() - 1
    bucket = (q >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(q), np.int64)
    mark = ((q << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32)
    low, end = to[bucket].astype(np.int64), to[bucket + 1].astype(np.int64)
    high, last = end, max(0, len(print_) - 1)
    if not len(print_):
        return np.full(len(q), -1)
    for _ in range(int((end - low).max(initial=0)).bit_length()):
        mid = (low + high) >> 1
        less = (low < high) & (print_[np.minimum(mid, last)] < mark)
        low, high = np.where(less, mid + 1, low), np.where(less, high, mid)
    return np.where((low < end) & (print_[np.minimum(low, last)] == mark), low, -1)


def counted_at(table: str, q: np.ndarray) -> np.ndarray:
    """The count of each hash in a table of counts, 0 for those that are not there."""
    found = places(table, q)
    good = np.flatnonzero(found >= 0)
    count, big, many = (mapped(f"{table}/{x}.npy") for x in ("count", "big", "many"))
    c = count[found[good]].astype(np.int64)
    if len(big):
        over = np.flatnonzero(c == BYTE)
        c[over] = many[np.searchsorted(big, found[good[over]])]
    out = np.zeros(len(q), np.int64)
    out[good] = c
    return out


def figures_at(table: str, q: np.ndarray) -> np.ndarray:
    """The four figures of each context's hash in a coded table, zeros for those that are not there."""
    found = places(table, q)
    good = np.flatnonzero(found >= 0)
    out = np.zeros((len(q), 4), np.int64)
    out[good] = mapped(f"{table}/rows.npy")[mapped(f"{table}/code.npy")[found[good]]]
    return out


def ranges(key: np.ndarray, parts: int) -> list[int]:
    """Where each of the equal ranges of all hashes begins among sorted ones, and their end."""
    cut = np.searchsorted(key, np.array([((s << 64) // parts) for s in range(1, parts)], dtype=np.uint64)) if parts > 1 else []
    return [0, *cut, len(key)]


def scale(c: np.ndarray) -> np.ndarray:
    """The power of two that a count reaches."""
    return np.frexp(c.astype(np.float64))[1] - 1


class Lexicon:
    """Numbers of words: the more frequent (by powers of two) come first. Names lie in ranges, one folder each."""

    def __init__(self, path: str, naming: Naming, parts: int, starts: dict[int, np.ndarray]) -> None:
        self.path, self.naming, self.parts, self.starts = path, naming, parts, starts

    def find(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids and counts of sorted distinct names; NONE and 0 for unknown ones."""
        ids, count, edge = np.zeros(len(key), np.uint32), np.zeros(len(key), np.int64), ranges(key, self.parts)
        for s in range(self.parts):
            a, b = edge[s], edge[s + 1]
            if a < b and s in self.starts:
                own, n, rank = (mapped(f"{self.path}/w{s}/{x}.npy") for x in ("key", "count", "rank"))
                at = np.minimum(np.searchsorted(own, key[a:b]), len(own) - 1)
                hit = np.flatnonzero(own[at] == key[a:b])
                at = at[hit]
                count[a + hit] = n[at]
                ids[a + hit] = self.starts[s][scale(n[at])] + rank[at]
        return ids, count


def build_lexicon(docs: DataFrame, path: str) -> tuple[Lexicon, dict[str, int], np.ndarray]:
    """The numbered words, how many tokens, words and texts there are, and the ids of very common words."""
    spark, naming = docs.sparkSession, Naming()
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def counted(batches):
        held, size = [], 0

        def flush():
            nonlocal held, size
            key, _, (n,) = summed(*(np.concatenate(x) for x in zip(*held)))
            held, size, e, out = [], 0, ranges(key, parts), []
            for s in range(parts):
                a, b = e[s], e[s + 1]
                if a < b:
                    out.append((s, int(b - a), squeezed(steps(key[a:b]), n[a:b].astype("<u8"))))
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], kind) for k, kind in enumerate((pa.int32(), pa.int64(), pa.binary()))], names=["part", "n", "body"])

        for batch in pieces(batches, most=2 << 20):
            key, which, _ = tokens(batch.column("text"), naming)
            held.append((key, np.bincount(which, minlength=len(key)).astype(np.int64)))
            size += len(key)
            if size >= HELD:
                yield flush()
        if held:
            yield flush()

    def stored(table: pa.Table) -> pa.Table:
        k, keys, ns = table.column("part")[0].as_py(), [], []
        for n, body in zip(table.column("n").to_pylist(), table.column("body").to_pylist()):
            key, c = expanded(body, n, "<u8", "<u8")
            keys.append(np.cumsum(key, dtype=np.uint64))
            ns.append(c.astype(np.int64))
        key, _, (n,) = summed(np.concatenate(keys), np.concatenate(ns))
        level, rank = scale(n), np.zeros(len(n), np.uint32)
        rows = [("tokens", 0, int(n.sum())), ("words", 0, len(n)), ("texts", 0, int(n[key == END].sum()))]
        for c in np.unique(level).tolist():
            own = level == c
            rank[own] = np.arange(own.sum())
            rows.append(("level", c, int(own.sum())))
        rows += [("common", int(scale(n[i : i + 1])[0]), int(rank[i])) for i in np.flatnonzero(n > SHARD // 2)]  # few: a shard has one or two
        store(f"{path}/w{k}", key=key, count=n.astype(np.uint32) if n.max() < 1 << 32 else n, rank=rank)
        return pa.table({"part": pa.array([k] * len(rows), pa.int32()), "what": [r[0] for r in rows], "a": pa.array([r[1] for r in rows], pa.int64()), "b": pa.array([r[2] for r in rows], pa.int64())})

    rows = docs.select("text").mapInArrow(counted, "part int, n long, body binary").groupBy("part").applyInArrow(stored, "part int, what string, a long, b long").collect()
    sums = {x: sum(r.b for r in rows if r.what == x) for x in ("tokens", "words", "texts")}
    starts, at = {r.part: np.zeros(64, np.uint32) for r in rows}, FIRST
    for r in sorted((r for r in rows if r.what == "level"), key=lambda r: (-r.a, r.part)):
        starts[r.part][r.a] = at
        at += r.b
    common = np.array([BEGIN, *(int(starts[r.part][r.a]) + r.b for r in rows if r.what == "common")], np.uint32)
    return Lexicon(path, naming, parts, starts), sums, np.sort(common)


class Model:
    """Where the arrays are, and the few numbers that hold for all of them."""

    def __init__(self, path: str, order: int, shards: int, lexicon: Lexicon, common: np.ndarray, meta: dict[str, int]) -> None:
        self.path, self.order, self.shards, self.lexicon, self.common, self.meta = path, order, shards, lexicon, common, meta
        self.total, self.vocabulary = meta["tokens"], meta["words"]
        self.off = {k: discounts([meta.get(f"level{k}-{j}", 0) for j in range(1, 5)]) for k in range(1, order + 1)}
        self.kinds = max(1, meta.get("pairs", 0))

    def figures(self, ids: np.ndarray) -> np.ndarray:
        """before, total, one, two, more of words by their ids."""
        out, part = np.zeros((len(ids), 5), np.int64), ids % self.shards
        for k in np.unique(part).tolist():
            if there(f"{self.path}/f{k}", "code"):
                own = np.flatnonzero(part == k)
                out[own] = mapped(f"{self.path}/f{k}/rows.npy")[mapped(f"{self.path}/f{k}/code.npy")[ids[own] // self.shards]]
        return out

    def level(self, k: int, gram: np.ndarray, ctx: np.ndarray, dealt: np.ndarray, by: np.ndarray, edge: np.ndarray, known: np.ndarray, found: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Figures of the contexts that may be known and counts of the runs of length k that may be found, shard by shard."""
        n, m = np.zeros(len(gram), np.int64), np.zeros((len(gram), 4), np.int64)
        if k > 2:
            far = np.flatnonzero(known & dealt)
            far = far[np.argsort(ctx[far])]
            cut = ranges(ctx[far], self.shards)
            for s in range(self.shards):
                own = by[edge[s] : edge[s + 1]]
                for name, own in (("c", own[known[own] & ~dealt[own]]), ("q", far[cut[s] : cut[s + 1]])):
                    if len(own) and there(table := f"{self.path}/{name}{k}-{s}"):
                        m[own] = figures_at(table, ctx[own])
            found = found & (m[:, 0] > 0)
        for s in range(self.shards):
            own = by[edge[s] : edge[s + 1]]
            own = own[found[own]]
            if len(own) and there(table := f"{self.path}/g{k}-{s}"):
                n[own] = counted_at(table, gram[own])
        return n, m

    def score(self, column: pa.Array) -> tuple[np.ndarray, ...]:
        """Tokens, known tokens, base score and model score of each text."""
        key, which, to = tokens(column, self.lexicon.naming)
        ids, count = self.lexicon.find(key)
        v, meta, d = self.vocabulary, self.meta, self.off
        cols = columns(ids[which], to, self.order)
        u, w = cols[:2]
        # a context has the figures of its own id; a word that is not known has none
        own, at = np.unique(np.concatenate([ids, np.array([BEGIN], np.uint32)]), return_inverse=True)
        t = self.figures(own)
        seen, total, one, two, more = t.T
        wi, ui = at[: len(key)][which], np.empty(len(w), np.int64)
        ui[1:] = wi[:-1]
        ui[to[:-1]] = at[-1]
        spread = (d[1][0] * meta.get("level1-1", 0) + d[1][1] * meta.get("level1-2", 0) + d[1][2] * (v - meta.get("level1-1", 0) - meta.get("level1-2", 0))) / self.kinds if v else 1.0
        prob = (np.maximum(seen - off(seen, d[1]), 0) / self.kinds + spread / (v + 1))[wi]
        # runs, shard by shard
        gram, ctx = pair(u, w), context(u)
        shard, dealt = shard_of(u, gram, self.common, self.shards), np.isin(u, self.common)
        by = np.argsort(shard.astype(np.uint16 if self.shards <= WIDE else np.int64), kind="stable")
        edge = np.searchsorted(shard[by], np.arange(self.shards + 1))
        known = u != NONE
        n, _ = self.level(2, gram, ctx, dealt, by, edge, known, known & (w != NONE))
        left = np.where(total > 0, (d[2][0] * one + d[2][1] * two + d[2][2] * more) / np.maximum(total, 1), 1.0)
        prob = np.maximum(n - off(n, d[2]), 0) / np.maximum(total, 1)[ui] + left[ui] * prob
        for k in range(3, self.order + 1):
            x = cols[k - 1]
            gram, ctx, known = longer(gram, x), longer(ctx, x), known & (x != NONE)
            n, m = self.level(k, gram, ctx, dealt, by, edge, known, known & (n > 0))  # a run is found only where its ending is
            all_ = m[:, 0]
            rest = np.where(all_ > 0, (m[:, 1:] @ np.array(d[k])) / np.maximum(all_, 1), 1.0)
            prob = np.maximum(n - off(n, d[k]), 0) / np.maximum(all_, 1) + rest * prob
        base = np.log10((count + 1) / (self.total + v + 1))[which]
        add = lambda y: np.add.reduceat(y, to[:-1]) if len(to) > 1 else y[:0]
        return np.diff(to), add((count > 0)[which].astype(np.int64)), add(base), add(np.log10(prob))


def build(docs: DataFrame, order: int = 3) -> Model:
    """Counts the model of (text) rows and writes it into the shared folder. No rows: a model that knows nothing.

    order: tokens in the longest runs that are counted, 2 at least. The number of parts follows the tokens."""
    if order < 2:
        raise ValueError("order must be 2 or more")
    path = folder(docs.sparkSession, "lm")
    lexicon, sums, common = build_lexicon(docs, path)
    shards, size = max(1, -(-sums["tokens"] // SHARD)), sums["words"] + FIRST

    def counted(batches):
        held, kept = [], 0

        def flush():
            nonlocal held, kept
            used = np.unique(np.concatenate([ids for ids, _ in held]))
            cols = [np.concatenate(c) for c in zip(*([np.searchsorted(used, ids).astype(np.uint32)[c] for c in part] for ids, part in held))]
            held, kept = [], 0
            cols, n = sorted_rows(cols)
            cols = [used[c] for c in cols]
            s = shard_of(cols[0], pair(cols[0], cols[1]), common, shards)
            by = np.argsort(s.astype(np.uint16) if shards <= WIDE else s, kind="stable")
            cols, n = [c[by] for c in cols], n[by].astype("<u4")
            edge, out = np.searchsorted(s[by], np.arange(shards + 1)), []
            for k in range(shards):
                i, j = edge[k], edge[k + 1]
                if i < j:
                    out.append((k, int(j - i), squeezed(steps(cols[0][i:j]), steps(cols[1][i:j]), *(c[i:j] for c in cols[2:]), n[i:j])))
            return pa.RecordBatch.from_arrays([pa.array([y[x] for y in out], kind) for x, kind in enumerate((pa.int32(), pa.int64(), pa.binary()))], names=["shard", "n", "body"])

        most = HELD // 2
        for batch in pieces(batches, most=2 << 20):
            key, which, to = tokens(batch.column("text"), lexicon.naming)
            ids = np.concatenate([np.array([NONE, BEGIN], np.uint32), lexicon.find(key)[0]])
            cols = columns((which + 2).astype(np.uint32), to, order)
            for i in range(0, len(which), most):
                part = [c[i : i + most] for c in cols]
                if kept + len(part[0]) > HELD:
                    yield flush()
                held.append((ids, part))
                kept += len(part[0])
        if held:
            yield flush()

    out_fields = "shard int, kind int, n long, body binary, name string, value long"

    def passed(rows: list[tuple], few: dict[str, int]) -> pa.Table:
        z = [*((s, kind, n, body, None, None) for s, kind, n, body in rows), *((0, None, None, None, name, n) for name, n in few.items())]
        kinds = (pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.string(), pa.int64())
        return pa.table({name: pa.array([r[j] for r in z], kind) for j, (name, kind) in enumerate(zip(("shard", "kind", "n", "body", "name", "value"), kinds))})

    def figures(key: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        """Of each context: the sum of counts and how many are one, two and more."""
        of, _, sums = summed(key, c, (c == 1).astype(np.int64), (c == 2).astype(np.int64), (c > 2).astype(np.int64))
        return of, sums

    def derived(table: pa.Table) -> pa.Table:
        """Writes a shard of all levels; passes on what words and the contexts of common words get from it."""
        shard, parts = table.column("shard")[0].as_py(), []
        for n, body in zip(table.column("n").to_pylist(), table.column("body").to_pylist()):
            u, w, *x, c = expanded(body, n, *["<u4"] * (order + 1))
            parts.append([np.cumsum(u, dtype="<u4"), np.cumsum(w, dtype="<u4"), *x, c.astype(np.int64)])
        del table
        *cols, c = (np.concatenate(y) for y in zip(*parts))
        del parts
        used, cols[0] = np.unique(cols[0], return_inverse=True)
        cols, a = sorted_rows(cols, c)
        cols[0] = used[cols[0]]
        size_of = sum((x != NONE).astype(np.int8) for x in cols)  # tokens of a run; shorter ones start at the beginning of a text
        few, rows = {}, []
        for k in range(order, 1, -1):
            if k < order:
                begin = heads(*cols[:k])
                a = np.add.reduceat(np.where(size_of > k, 1, a), begin)
                cols, size_of = [x[begin] for x in cols[:k]], np.minimum(size_of[begin], k)
            own = np.flatnonzero(size_of == k)
            u, w, *x = (y[own] for y in cols)
            n = a[own]
            if not len(own):
                continue
            few |= {f"level{k}-{j}": int((n == j).sum()) for j in (1, 2, 3, 4)}
            gram, ctx = pair(u, w), context(u)
            for y in x:
                gram, ctx = longer(gram, y), longer(ctx, y)
            by = np.argsort(gram)
            store(f"{path}/g{k}-{shard}", **placed(gram[by]), **counts(n[by]))
            del gram, by
            if k > 2:
                far = np.isin(u, common)
                if not far.all():
                    h, sums = figures(ctx[~far], n[~far])
                    store(f"{path}/c{k}-{shard}", **placed(h), **coded(*sums))
                if far.any():
                    h, sums = figures(ctx[far], n[far])
                    e = ranges(h, shards)
                    rows += [(s, k, int(e[s + 1] - e[s]), squeezed(steps(h[e[s] : e[s + 1]]), *(y[e[s] : e[s + 1]].astype("<u4") for y in sums))) for s in range(shards) if e[s] < e[s + 1]]
            else:
                few["pairs"] = len(n)
                before, _, (seen,) = summed(w, np.ones(len(w), np.int64))
                of, sums = figures(u, n)
                key = np.union1d(before, of)
                col = np.zeros((5, len(key)), np.int64)
                col[0, np.searchsorted(key, before)] = seen
                col[1:, np.searchsorted(key, of)] = sums
                by = np.argsort(key % shards, kind="stable")
                key, col = key[by], col[:, by].astype("<u4")
                e = np.searchsorted(key % shards, np.arange(shards + 1))
                rows += [(s, 1, int(e[s + 1] - e[s]), squeezed(steps(key[e[s] : e[s + 1]] // np.uint32(shards)), *(y[e[s] : e[s + 1]] for y in col))) for s in range(shards) if e[s] < e[s + 1]]
        return passed(rows, few)

    def ended(table: pa.Table) -> pa.Table:
        """Writes a part of the figures of words and of the contexts of common words; passes on the few numbers."""
        out: dict[str, int] = {}
        held: dict[int, list] = {}
        shard = table.column("shard")[0].as_py()
        for kind, n, body, name, value in zip(*(table.column(y).to_pylist() for y in ("kind", "n", "body", "name", "value"))):
            if name:
                out[name] = out.get(name, 0) + value
            else:
                held.setdefault(kind, []).append(expanded(body, n, *(["<u4"] * 6 if kind == 1 else ["<u8", *["<u4"] * 4])))
        for kind, parts in held.items():
            key = np.concatenate([np.cumsum(p[0], dtype=p[0].dtype) for p in parts])
            key, _, sums = summed(key, *(np.concatenate([p[j] for p in parts]).astype(np.int64) for j in range(1, len(parts[0]))))
            if kind == 1:  # ids are dense: a row for each of this part's, whether it has figures or not
                rows = np.zeros((5, -(-(size - shard) // shards)), np.int64)
                rows[:, key] = sums
                store(f"{path}/f{shard}", **coded(*rows))
                out |= {f"level1-{j}": int((sums[0] == j).sum()) for j in (1, 2, 3, 4)}
            else:
                store(f"{path}/q{kind}-{shard}", **placed(key), **coded(*sums))
        return pa.table({"name": pa.array(list(out), pa.string()), "n": pa.array(list(out.values()), pa.int64())})

    runs = docs.select("text").mapInArrow(counted, "shard int, n long, body binary")
    parts = runs.groupBy("shard").applyInArrow(derived, out_fields)
    meta = {r[0]: r[1] for r in parts.groupBy("shard").applyInArrow(ended, "name string, n long").groupBy("name").agg(F.sum("n")).collect()}
    return Model(path, order, shards, lexicon, common, {**sums, **meta})


def held_out(doc_id: str = "doc_id", modulus: int = 7, remainder: int = 2):
    """Whether crc32 of the id as text has this remainder; a null id counts as an empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % modulus == remainder


def score_texts(docs: DataFrame, model: Model | None = None, id_col: str = "doc_id", text_col: str = "text", order: int = 3) -> DataFrame:
    """One row per row of `docs`: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, perplexity.

    Tokens are words, A-Z lower-cased, and one end. Without a model, one of this order is built of the rows that are not held out.
    base_score is of add-one unigrams, score is the model's log10 probability. A null text is empty and has its end
    alone; a null id is not held out; repeated rows count and are scored each; with no rows to learn from, every
    token is unknown; no rows give no rows; other columns are ignored.
    """
    rows = texts(docs, id_col, text_col).withColumn("held_out", held_out())
    model = model or build(rows.where(~F.col("held_out")), order)

    def run(batches):
        for batch in pieces(batches, most=2 << 20):
            n, known, base, score = model.score(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(n), pa.array(known), pa.array(np.full(len(n), model.total, np.int64)), pa.array(base), pa.array(score), pa.array(10.0 ** (-score / n))], names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity"])

    return rows.select("doc_id", "held_out", "text").mapInArrow(run, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, perplexity double")


def op8_lm(spark, sf_dir):
    return score_texts(load(spark, sf_dir, "documents"), order=3)
