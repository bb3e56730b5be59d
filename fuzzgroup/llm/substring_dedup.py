"""Long repeated passages, found by recompression.

Words are named by their content. Rounds then name short runs of one symbol, and pairs of a left and a right
symbol, where the side of a symbol follows from its name alone. Each decision sees only a few words around it,
so that equal windows hold equal symbols but for a margin at their ends. Every window is represented by the
highest symbol inside that margin with the words that any window around it must share; symbols that occur once
free all of their windows. The windows of the others are compared as wholes, by 96 bits of content.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import POWERS, Naming, Numbered, load, mix, pieces, text_buffer, window_hashes, word_spans

WINDOW = 35
#: The rounds: ("run", equal symbols in a run) or ("pair", most words of a symbol).
#: Rows whose marks travel together: 2 ** STRETCH that follow each other.
STRETCH = 12
ROUNDS = (("run", 2), ("pair", 3), ("pair", 5))


def margins(rounds=ROUNDS) -> tuple[int, int]:
    """Words at either end of a window whose symbols may depend on what lies outside, and the longest symbol."""
    margin, longest = 0, 1
    for kind, most in rounds:
        margin += most * longest if kind == "run" else longest
        longest = most * longest if kind == "run" else most
    return margin, longest


def name_runs(name: np.ndarray, size: np.ndarray, first: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of 2 to `most` equal symbols become one symbol; longer runs stay as they are."""
    head = np.ones(len(name), bool)
    head[1:] = (name[1:] != name[:-1]) | first[1:]
    begin = np.flatnonzero(head)
    count = np.diff(np.append(begin, len(name)))
    short = (count > 1) & (count <= most)
    if not short.any():
        return name, size, first
    stay = head | ~np.repeat(short, count)
    new, wide = name.copy(), size.copy()
    at, k = begin[short], count[short]
    new[at] = mix(name[at] + k.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    wide[at] = size[at] * k
    return new[stay], wide[stay], first[stay]


def name_pairs(name: np.ndarray, size: np.ndarray, first: np.ndarray, most: int, salt: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A left symbol and the right symbol after it become one symbol, if that has `most` words at most."""
    left = (mix(name + np.uint64(salt)) & np.uint64(1)).astype(bool)
    joins = np.zeros(len(name), bool)
    joins[:-1] = left[:-1] & ~left[1:] & ~first[1:] & (size[:-1] + size[1:] <= most)
    at = np.flatnonzero(joins)
    new, wide = name.copy(), size.copy()
    new[at] = mix(mix(name[at]) + name[at + 1] * np.uint64(0xD6E8FEB86659FD93) + np.uint64(salt))
    wide[at] += size[at + 1]
    stay = np.ones(len(name), bool)
    stay[at + 1] = False
    return new[stay], wide[stay], first[stay]


def recompress(h: np.ndarray, before: np.ndarray, rounds=ROUNDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Names, first words and lengths of the symbols of the last round, over all rows end to end."""
    first = np.zeros(len(h), bool)
    first[before[:-1][before[:-1] < len(h)]] = True
    name, size = h, np.ones(len(h), np.int64)
    for salt, (kind, most) in enumerate(rounds):
        name, size, first = name_runs(name, size, first, most) if kind == "run" else name_pairs(name, size, first, most, 2 * salt + 1)
    return name, np.cumsum(size) - size, size


def anchors(h: np.ndarray, before: np.ndarray, window: int = WINDOW, rounds=ROUNDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(key, first window, windows) of each stretch of windows that has one symbol as its anchor.

    A window's anchor is the longest, then highest, then first symbol that lies inside its margins. The key is of
    all words from `margin` before the symbol to `margin` after it, which each of these windows covers.
    """
    margin, longest = margins(rounds)
    assert window - 2 * margin >= 2 * longest - 1, "a window must hold a whole symbol inside its margins"
    lengths = np.diff(before)
    n = np.maximum(lengths - window + 1, 0)
    if not n.sum():
        none = np.zeros(0, np.int64)
        return none.astype(np.uint64), none, none
    start = np.arange(n.sum()) + np.repeat(before[:-1] - (np.cumsum(n) - n), n)
    name, at, size = recompress(h, before, rounds)
    value = (name >> np.uint64(8)) | (size.astype(np.uint64) << np.uint64(56))
    lo = np.searchsorted(at, start + margin)
    hi = np.searchsorted(at + size, start + window - margin, "right")
    span = hi - lo
    level = np.frexp(span.astype(np.float32))[1].astype(np.int64) - 1
    best, pick = np.arange(len(value)), np.zeros(len(start), np.int64)
    for k in range(int(level.max()) + 1):
        own = np.flatnonzero(level == k)
        a, b = best[lo[own]], best[hi[own] - (1 << k)]
        pick[own] = np.where(value[a] >= value[b], a, b)
        step = 1 << k
        if len(best) > step:
            a, b = best[:-step], best[step:]
            best = np.where(value[a] >= value[b], a, b)
    head = np.ones(len(pick), bool)
    head[1:] = (pick[1:] != pick[:-1]) | (start[1:] != start[:-1] + 1)
    begin = np.flatnonzero(head)
    sym = pick[begin]
    left, right = at[sym] - margin, at[sym] + size[sym] + margin
    up, down = POWERS.get(len(h) + 1)
    sums = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(h * up[: len(h)], out=sums[1:])
    key = mix((sums[right] - sums[left]) * down[left] + size[sym].astype(np.uint64))
    return key, start[begin], np.diff(np.append(begin, len(pick)))


# -- keys that occur more than once, over the cluster -----------------------------------------------------

BLOCK = "shard int, keys binary, own binary, marks binary, rows binary, known boolean"


def dealt(hi: np.ndarray, lo: np.ndarray | None, own: np.ndarray, mark: np.ndarray, rows: np.ndarray, shards: int, turn: int):
    """Rows of BLOCK: keys by shard in order, whose they are and their marks.

    Of a key that a block holds more than once one goes to the key's shard, as two would; the others are known to be
    shared and go wherever there is room, so that no shard has to take a frequent key many times from a block.
    """
    by = np.argsort(hi, kind="stable") if lo is None else np.lexsort((lo, hi))
    hi, own, mark = hi[by], own[by], mark[by]
    head = np.ones(len(hi), bool)
    head[1:] = hi[1:] != hi[:-1]
    if lo is not None:
        lo = lo[by]
        head[1:] |= lo[1:] != lo[:-1]
    begin = np.flatnonzero(head)
    many = np.diff(np.append(begin, len(hi))) > 1
    out = []

    def add(shard, k1, k2, o, m, known):
        docs, local = np.unique(o, return_inverse=True)
        if known is None:
            keys = b""
        else:
            raw = np.ascontiguousarray(k1.astype("<u8")).view(np.uint8).reshape(-1, 8)
            keys = (raw if k2 is None else np.concatenate([raw, np.ascontiguousarray(k2.astype("<u8")).view(np.uint8).reshape(-1, 8)[:, 4:]], axis=1)).tobytes()
        out.append((shard, keys, local.astype("<u4").tobytes(), m.astype("<u4").tobytes(), rows[docs].astype("<i8").tobytes(), known is None))

    k1, k2, o = hi[begin], None if lo is None else lo[begin], own[begin]
    m = mark[begin].astype(np.uint64) | (many.astype(np.uint64) << np.uint64(31))
    edge = np.searchsorted(k1, (np.arange(1, shards, dtype=object) * (1 << 64) // shards).astype(np.uint64)) if shards > 1 else np.zeros(0, np.int64)
    edge = np.concatenate([[0], edge, [len(k1)]])
    for s in range(shards):
        a, b = edge[s], edge[s + 1]
        if b > a:
            add(s, k1[a:b], None if k2 is None else k2[a:b], o[a:b], m[a:b], False)
    if not head.all():
        add(turn % shards, None, None, own[~head], mark[~head], None)
    return pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int32()), *(pa.array([x[k] for x in out], pa.binary()) for k in (1, 2, 3, 4)), pa.array([x[5] for x in out], pa.bool_())], names=["shard", "keys", "own", "marks", "rows", "known"])


def shared(blocks: DataFrame, width: int) -> DataFrame:
    """(row, marks): the marks (32 bits each) of a row's entries whose key occurs more than once.

    Shards pass them on in stretches of rows, so that what they make follows the data and not the number of shards.
    """

    def met(table: pa.Table) -> pa.Table:
        keys, own, marks, rows, base, free = [], [], [], [], 0, []
        for k, o, m, r, known in zip(*(table.column(c).to_pylist() for c in ("keys", "own", "marks", "rows", "known"))):
            o = np.frombuffer(o, "<u4").astype(np.int64) + base
            m = np.frombuffer(m, "<u4")
            rows.append(np.frombuffer(r, "<i8"))
            base += len(rows[-1])
            if known:
                free.append((o, m))
            else:
                keys.append(np.frombuffer(k, np.uint8).reshape(-1, width))
                own.append(o)
                marks.append(m)
        who, what = [o for o, _ in free], [m for _, m in free]
        if keys:
            raw, o, m = np.concatenate(keys), np.concatenate(own), np.concatenate(marks)
            hi = np.ascontiguousarray(raw[:, :8]).view("<u8").reshape(-1)
            if width > 8:
                lo = np.ascontiguousarray(raw[:, 8:]).view("<u4").reshape(-1)
                by = np.lexsort((lo, hi))
                lo = lo[by]
            else:
                by = np.argsort(hi, kind="stable")
            hi, o, m = hi[by], o[by], m[by]
            del raw, keys
            same = hi[1:] == hi[:-1]
            if width > 8:
                same &= lo[1:] == lo[:-1]
            twice = (m >> np.uint32(31)).astype(bool)
            twice[1:] |= same
            twice[:-1] |= same
            who.append(o[twice])
            what.append(m[twice] & np.uint32(0x7FFFFFFF))
        o, m = (np.concatenate([np.zeros(0, np.int64), *who]), np.concatenate([np.zeros(0, np.uint32), *what]))
        row = np.concatenate(rows)[o]
        by = np.argsort(row, kind="stable")
        row, m = row[by], m[by].astype("<u4")
        stretch, place = row >> STRETCH, (row & ((1 << STRETCH) - 1)).astype("<u2")
        begin = np.flatnonzero(np.concatenate([[True], stretch[1:] != stretch[:-1]])) if len(row) else np.zeros(0, np.int64)
        ends = np.append(begin[1:], len(row)).astype(np.int64)
        return pa.table({"stretch": stretch[begin], "own": pa.array([place[a:b].tobytes() for a, b in zip(begin, ends)], pa.binary()), "marks": pa.array([m[a:b].tobytes() for a, b in zip(begin, ends)], pa.binary())})

    def gathered(table: pa.Table) -> pa.Table:
        own = np.concatenate([np.frombuffer(x, "<u2") for x in table.column("own").to_pylist()])
        m = np.concatenate([np.frombuffer(x, "<u4") for x in table.column("marks").to_pylist()])
        by = np.argsort(own, kind="stable")
        own, raw = own[by], m[by].tobytes()
        begin = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
        ends = np.append(begin[1:], len(own))
        first = table.column("stretch")[0].as_py() << STRETCH
        return pa.table({"row": own[begin].astype(np.int64) + first, "marks": pa.array([raw[4 * a : 4 * b] for a, b in zip(begin.tolist(), ends.tolist())], pa.binary())})

    found = blocks.groupBy("shard").applyInArrow(met, "stretch long, own binary, marks binary")
    return found.groupBy("stretch").applyInArrow(gathered, "row long, marks binary")


def drop_repeats(docs: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of `docs`: doc_id, n_words, n_removed, kept (the words that stay, joined by one space), kept_sha256.

    A word goes if a window of `window` words covers it whose word sequence also starts anywhere else, in the same
    row too; windows are those of the input. A null text has no words; a null id stays null; rows that repeat
    are copies of each other and lose their windows like any; no rows give no rows; other columns are ignored.
    """
    rows, naming = Numbered(docs).texts(id_col, text_col), Naming()
    shards = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def named(column, second=False):
        buf, offs = text_buffer(column)
        starts, ends, before = word_spans(buf, offs)
        return (*naming.twice(buf, starts, ends), before) if second else (naming.words(buf, starts, ends), before)

    def symbols(batches):
        for turn, batch in enumerate(pieces(batches, most=2 << 20)):
            h, before = named(batch.column("text"))
            key, at, count = anchors(h, before, window)
            if len(key):
                # A mark is the first window in its row and, in five bits, how many there are but one.
                own = np.searchsorted(before, at, "right") - 1
                extra = np.repeat(np.arange(len(at)), -(-count // 32))
                nth = np.arange(len(extra)) - np.searchsorted(extra, extra)
                mark = ((at - before[own])[extra] + 32 * nth) * 32 + np.minimum(count[extra] - 32 * nth, 32) - 1
                yield dealt(key[extra], None, own[extra], mark, batch.column("row").to_numpy(), shards, turn)

    def windows(batches):
        for turn, batch in enumerate(pieces(batches, most=2 << 20)):
            h, g, before = named(batch.column("text"), True)
            hi, lo = window_hashes(h, window), window_hashes(g, window)
            own, at = [], []
            for i, marks in enumerate(batch.column("marks").to_pylist()):
                m = np.frombuffer(marks, "<u4").astype(np.int64)
                n = m % 32 + 1
                first = np.repeat(m // 32 - (np.cumsum(n) - n), n) + np.arange(n.sum())
                first = np.unique(first)
                own.append(np.full(len(first), i))
                at.append(first)
            own, at = np.concatenate(own), np.concatenate(at)
            if len(own):
                where = before[own] + at
                yield dealt(hi[where], lo[where], own, at, batch.column("row").to_numpy(), shards, turn)

    def cut(batches):
        for batch in pieces(batches, most=2 << 20):
            buf, offs = text_buffer(batch.column("text"))
            raw = buf.tobytes()
            total, gone, kept = [], [], []
            for i, marks in enumerate(batch.column("marks").to_pylist()):
                words = raw[offs[i] : offs[i + 1]].split()
                total.append(len(words))
                if marks:
                    step = np.zeros(len(words) + 1, np.int64)
                    first = np.frombuffer(marks, "<u4").astype(np.int64)
                    np.add.at(step, first, 1)
                    np.add.at(step, first + window, -1)
                    stay = np.cumsum(step)[:-1] == 0
                    words = [w for w, s in zip(words, stay.tolist()) if s]
                gone.append(total[-1] - len(words))
                kept.append(b" ".join(words))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array([k.decode() for k in kept]), pa.array([hashlib.sha256(k).hexdigest() for k in kept])], names=["doc_id", "n_words", "n_removed", "kept", "kept_sha256"])

    some = shared(rows.mapInArrow(symbols, BLOCK), 8)
    held = rows.join(some, "row").select("row", "doc_id", "text", "marks").mapInArrow(windows, BLOCK)
    found = shared(held, 12)
    done = rows.join(found, "row", "left").select("doc_id", "text", "marks")
    return done.mapInArrow(cut, "doc_id long, n_words long, n_removed long, kept string, kept_sha256 string")


def op3_substring_dedup(spark, sf_dir):
    return drop_repeats(load(spark, sf_dir, "documents")).drop("kept")


SQL = """
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, i, array_to_string(w[i:i+34], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 33)) AS i FROM w WHERE len(w) >= 35)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY g) AS n FROM s) WHERE n > 1),
c AS (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS i FROM r),
k AS (SELECT w.doc_id, w.w, coalesce(list(c.i) FILTER (c.i IS NOT NULL), []) AS gone FROM w LEFT JOIN c USING (doc_id) GROUP BY w.doc_id, w.w),
m AS (SELECT doc_id, w, gone, list_transform(range(1, len(w) + 1), lambda i: i) AS at FROM k),
e AS (SELECT doc_id, len(w) AS n_words, len(gone) AS n_removed, w, list_sort(gone) AS gone FROM m),
u AS (SELECT e.doc_id, string_agg(e.w[j], ' ' ORDER BY j) AS kept FROM (SELECT doc_id, w, gone, unnest(range(1, len(w) + 1)) AS j FROM e) e ANTI JOIN c ON c.doc_id = e.doc_id AND c.i = e.j GROUP BY e.doc_id)
SELECT e.doc_id, e.n_words, e.n_removed, sha256(coalesce(u.kept, '')) AS kept_sha256 FROM e LEFT JOIN u USING (doc_id)
"""
