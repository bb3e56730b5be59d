"""Byte-pair encoding and decoding of whole texts, equal to the tokenizers library's own result.

Texts are cut at ASCII white space, which this kind of tokenizer drops and never merges across, and chunks of plain
letters, digits and signs into their pieces, a whole batch at once; the ids of pieces and of other short chunks are
remembered by each worker. Long unsplit text is encoded by tree concatenation: halves are
encoded apart, then windows around each join are encoded again and grown until they agree with both sides.
Documents over LONG_TEXT bytes spread their halves over the cluster.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator
from functools import cache
from itertools import compress

import numpy as np
from fuzzgroup import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, SPACE, Naming, lanes, load, pieces, same_bytes, text_buffer, texts, word_spans

WORD_BPE = _tokenizer_assets.path("word_bpe_49k.json")
#: Bytes of the longest chunk that is remembered or cut by a batch, whole chunks and pieces of chunks a worker remembers, and bytes of text taken at a time.
SHORT, REMEMBERED, PARTS, BATCH = 48, 200_000, 400_000, 4 << 20
#: Symbols of a leaf of a long unsplit piece, tokens of the first window at a join, tokens that must agree.
LEAF, WINDOW, AGREE = 2048, 16, 2
#: Bytes over which a text is spread over the cluster, and of the segments it is spread in.
LONG_TEXT, SEGMENT = 1 << 16, 1 << 14


#: Characters whose normal form, lower case and class are plain are printable ASCII, and the letters U+00C0 to U+00FF.
#: Of each ASCII byte, in lower case, whether it is a letter, digit or sign; of the byte after 0xC3, whether both are a plain letter, and its lower case.
LETTER, DIGIT, SIGN = 1, 2, 3
KIND = np.array([LETTER if 97 <= b <= 122 else DIGIT if 48 <= b <= 57 else SIGN if 33 <= b <= 126 else 0 for b in range(256)], dtype=np.uint8)
KEEP = np.array([(1 << 8 * k) - 1 for k in range(8)] + [(1 << 64) - 1], np.uint64)
SECOND = np.array([0x80 <= b <= 0xBF and b not in (0x97, 0xB7) for b in range(256)])
SECOND_LOWER = np.array([b + 0x20 if 0x80 <= b <= 0x9E else b for b in range(256)], dtype=np.uint8)


def plain_pieces(buf: np.ndarray, offs: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, starts, ends, pieces before each row, whether each is plain): short chunks of plain characters in lower case and cut into contractions, runs of letters,
    single digits and runs of other signs; any other chunk as it is, whole."""
    if not len(starts):
        return buf, starts, ends, np.zeros(len(offs), np.int64), np.zeros(0, bool)
    low = LOWER[buf]
    kind = KIND[low]
    two = np.flatnonzero(buf[:-1] == 0xC3)
    two = two[SECOND[buf[two + 1]]]
    kind[two] = kind[two + 1] = LETTER
    low[two + 1] = SECOND_LOWER[buf[two + 1]]
    begin = kind == DIGIT
    begin[1:] |= (kind[1:] != kind[:-1]) & (kind[1:] > 0)
    head = np.zeros(len(buf), dtype=bool)
    head[starts] = True
    odd = np.flatnonzero((kind == 0) & ~SPACE[buf])
    special = np.flatnonzero((buf[:-1] == 60) & (buf[1:] == 124))
    whole = (ends - starts > SHORT) | (np.searchsorted(odd, starts) < np.searchsorted(odd, ends)) | (np.searchsorted(special, starts) < np.searchsorted(special, ends))
    if whole.any():
        edge = np.zeros(len(buf) + 1, dtype=np.int8)
        edge[starts[whole]] += 1
        edge[ends[whole]] -= 1
        inside = np.cumsum(edge[:-1], dtype=np.int8).view(bool)
        begin &= ~inside
        kind[inside] = 0
        low[inside] = buf[inside]
    begin |= head
    # A contraction begins with an apostrophe that no sign is before; its letters belong to it, and what follows begins anew.
    mark = np.flatnonzero((low == 39) & begin & (kind == SIGN))
    if len(mark):
        padded, heads, kinds = np.concatenate([low, np.zeros(4, np.uint8)]), np.concatenate([head, np.ones(4, bool)]), np.concatenate([kind, np.zeros(4, np.uint8)])
        x, y = padded[mark + 1], padded[mark + 2]
        one = np.isin(x, np.frombuffer(b"stmd", np.uint8)) & ~heads[mark + 1]
        pair = (((x == 114) | (x == 118)) & (y == 101) | (x == 108) & (y == 108)) & ~heads[mark + 1] & ~heads[mark + 2]
        begin[mark[one | pair] + 1] = False
        after = np.concatenate([mark[one] + 2, mark[pair] + 3])
        begin[after[kinds[after] == LETTER]] = True
    at = np.flatnonzero(begin)
    last = np.concatenate([np.flatnonzero(head[at])[1:] - 1, [len(at) - 1]])
    to = np.concatenate([at[1:], [0]])
    to[last] = ends
    return low, at, to, np.searchsorted(at, offs), kind[at] > 0


def byte_symbols() -> dict[int, str]:
    """The printable character that stands for each byte in byte-level vocabularies, for two-byte plain letters."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = {b: 256 + n for n, b in enumerate(b for b in range(256) if b not in set(shown))}
    return {x: "".join(chr(rest.get(b, b)) for b in chr(x).encode()) for x in range(0xDF, 0x100)}


SYMBOL = byte_symbols()
#: Second bytes of plain lower-case letters that stand for another character than the one of their number.
SHOWN = {chr(x.encode("utf-8")[1]): s[1] for x, s in ((chr(k), v) for k, v in SYMBOL.items()) if x.encode("utf-8")[1] != ord(s[1])}


class Remembered:
    """Ids and decoded forms of up to `most` words under their 64-bit names, in a few arrays; bytes are compared, not names alone."""

    def __init__(self, most: int) -> None:
        self.most, self.names, self.place = most, np.zeros(0, np.uint64), np.zeros(0, np.int32)
        self.flat = [np.zeros(0, np.uint8), np.zeros(0, "<u4"), np.zeros(0, np.uint8)]
        self.size = [np.zeros(0, np.int32) for _ in range(3)]
        self.index()

    def index(self) -> None:
        self.at = [np.cumsum(n, dtype=np.int64) - n for n in self.size]
        self.lanes = lanes(self.flat[0])

    def __len__(self) -> int:
        return len(self.place)

    def values(self) -> list[tuple[bytes, bytes]]:
        return [(x, y) for x, y in zip(*(self.own(k) for k in (1, 2)))]

    def items(self) -> list[tuple[bytes, tuple[bytes, bytes]]]:
        return list(zip(self.own(0), self.values()))

    def own(self, k: int) -> list[bytes]:
        return [self.flat[k][a : a + n].tobytes() for a, n in zip(self.at[k].tolist(), self.size[k].tolist())]

    def find(self, names: np.ndarray, at: np.ndarray, starts: np.ndarray, size: np.ndarray) -> np.ndarray:
        """The place of each word, -1 where it is not held; at: the words' bytes, eight from each place on as one number."""
        if not len(self):
            return np.full(len(names), -1, np.int64)
        near = np.minimum(np.searchsorted(self.names, names), len(self) - 1)
        place = self.place[near].astype(np.int64)
        hit = np.flatnonzero((self.names[near] == names) & (self.size[0][place] == size))
        same, rest, done = np.ones(len(hit), bool), np.arange(len(hit)), 0
        while len(rest):
            left = np.minimum(size[hit[rest]] - done, 8)
            same[rest] &= ((at[starts[hit[rest]] + done] ^ self.lanes[self.at[0][place[hit[rest]]] + done]) & KEEP[left]) == 0
            done += 8
            rest = rest[size[hit[rest]] > done]
        out = np.full(len(names), -1, np.int64)
        out[hit[same]] = place[hit[same]]
        return out

    def add(self, names: np.ndarray, words: list[bytes], ids: list[bytes], said: list[bytes]) -> None:
        """Words in the order of their names that are not held, up to the room that is left; of those that share a name with another, none."""
        if (room := self.most - len(self)) <= 0 or not words:
            return
        where = np.searchsorted(self.names, names)
        new = np.flatnonzero(np.append(self.names, ~names[-1])[where] != names)[:room]
        for k, (values, unit) in enumerate(((words, 1), (ids, 4), (said, 1))):
            some = [values[i] for i in new.tolist()]
            self.flat[k] = np.concatenate([self.flat[k], np.frombuffer(b"".join(some), "<u4" if unit == 4 else np.uint8)])
            self.size[k] = np.concatenate([self.size[k], np.array(list(map(len, some)), np.int32) // unit])
        place = np.arange(len(self), len(self) + len(new), dtype=np.int32)
        self.names, self.place = np.insert(self.names, where[new], names[new]), np.insert(self.place, where[new], place)
        self.index()


class Coder:
    """One tokenizer file in one worker; said: whether decoded forms are made and remembered too; remembered, parts: whole chunks
    and pieces of chunks that are remembered. Whatever is not is encoded again when it comes again."""

    def __init__(self, path: str, said: bool = True, remembered: int | None = None, parts: int | None = None) -> None:
        from tokenizers import Tokenizer, models

        raw = open(path, encoding="utf-8").read()
        self.tok = Tokenizer.from_str(raw)
        self.tok.no_truncation()
        self.tok.no_padding()
        spec = json.loads(raw)
        model, self.added = spec["model"], {t["content"]: t["id"] for t in spec["added_tokens"]}
        steps = (spec.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
        #: White space ends every piece and is dropped, so that chunks between it are encoded apart.
        self.apart = steps[0].get("type") == "Split" and steps[0]["behavior"] == "Removed" and steps[0]["invert"] and r"[^\s" in steps[0]["pattern"].get("Regex", "") and not any(t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"] for t in spec["added_tokens"])
        self.joined = spec.get("decoder") is None
        self.suffix = model.get("end_of_word_suffix") or ""
        if self.apart:
            merges = [tuple(m) if not isinstance(m, str) else tuple(m.split(" ")) for m in model["merges"]]
            self.inner = models.BPE(vocab=model["vocab"], merges=merges)
            self.final = models.BPE(vocab=model["vocab"], merges=merges, end_of_word_suffix=self.suffix or None)
            self.special = re.compile("(" + "|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        size = max([*model["vocab"].values(), *self.added.values()]) + 1
        self.names = [b""] * size
        for name, i in [*model["vocab"].items(), *self.added.items()]:
            self.names[i] = name.encode()
        self.four = [i.to_bytes(4, "little") for i in range(size)]
        self.naming = Naming()
        self.said, self.at, self.known = said, Remembered(REMEMBERED if remembered is None else remembered), Remembered(PARTS if parts is None else parts)

    def spoken(self, ids: np.ndarray) -> bytes:
        if not self.said:
            return b""
        if self.joined:
            return b" ".join([self.names[i] for i in ids.tolist()])
        return self.tok.decode(ids.tolist(), skip_special_tokens=False).encode()

    # -- long unsplit text -------------------------------------------------------------------------------

    def leaf(self, symbols: str, last: bool) -> list[tuple[int, int]]:
        """(id, symbols covered) of each token; last: the piece ends here, which the model marks."""
        out = [(t.id, len(t.value)) for t in (self.final if last else self.inner).tokenize(symbols)]
        if last and self.suffix and out:
            out[-1] = (out[-1][0], out[-1][1] - len(self.suffix))
        return out

    def join(self, symbols: str, left: list, right: list, last: bool) -> list[tuple[int, int]]:
        """The tokens of two neighbours as one: the window between them grows until both of its ends agree."""
        if not left or not right:
            return left or right
        cut, w = sum(n for _, n in left), WINDOW
        while True:
            a, b = left[-w:], right[:w]
            from_, to = cut - sum(n for _, n in a), cut + sum(n for _, n in b)
            got = self.leaf(symbols[from_:to], last and len(b) == len(right))
            if (len(a) == len(left) or got[:AGREE] == a[:AGREE]) and (len(b) == len(right) or got[-AGREE:] == b[-AGREE:]):
                return left[: len(left) - len(a)] + got + right[len(b) :]
            w *= 2

    def tree(self, symbols: str, leaves: list[list], last: bool) -> list[tuple[int, int]]:
        """Joins the tokens of neighbouring leaves pair by pair until one list is left."""
        spans, at = [], 0
        for x in leaves:
            n = sum(k for _, k in x)
            spans.append((at, at + n, x))
            at += n
        while len(spans) > 1:
            nxt = []
            for i in range(0, len(spans) - 1, 2):
                (s, _, x), (_, e, y) = spans[i : i + 2]
                nxt.append((s, e, self.join(symbols[s:e], x, y, last and e == at)))
            spans = nxt + spans[len(spans) // 2 * 2 :]
        return spans[0][2] if spans else []

    @staticmethod
    def halves(symbols: str) -> list[str]:
        if len(symbols) <= LEAF:
            return [symbols]
        mid = len(symbols) // 2
        return Coder.halves(symbols[:mid]) + Coder.halves(symbols[mid:])

    def parts(self, chunk: str) -> Iterator[tuple[int, str]]:
        """A chunk's special tokens (id, "") and its pieces (-1, symbols), in order."""
        for part in self.special.split(chunk) if self.special else [chunk]:
            if part in self.added:
                yield self.added[part], ""
            elif part:
                for piece, _ in self.tok.pre_tokenizer.pre_tokenize_str(self.tok.normalizer.normalize_str(part)):
                    yield -1, piece

    def long_chunk(self, chunk: bytes) -> np.ndarray:
        out: list[int] = []
        for special, piece in self.parts(chunk.decode()):
            if special >= 0:
                out.append(special)
            else:
                halves = self.halves(piece)
                out += [i for i, _ in self.tree(piece, [self.leaf(h, k == len(halves) - 1) for k, h in enumerate(halves)], True)]
        return np.array(out, dtype="<u4")

    # -- whole texts -------------------------------------------------------------------------------------

    def learn(self, units: list[bytes], plain: list[bool]) -> tuple[list[bytes], list[bytes]]:
        """Ids and decoded form of unseen plain pieces and whole chunks; the latter go through the library as they are."""
        coded, said, tokenize, four, names = [b""] * len(units), [b""] * len(units), self.final.tokenize, self.four, self.names
        symbols = b" ".join(compress(units, plain)).decode("latin-1")
        for x, y in SHOWN.items():
            symbols = symbols.replace(x, y)
        for k, x in zip(compress(range(len(units)), plain), symbols.split(" ")):
            own = [t.id for t in tokenize(x)]
            coded[k] = four[own[0]] if len(own) == 1 else b"".join([four[i] for i in own])
            if self.said:
                said[k] = b" ".join([names[i] for i in own])
        rest = [k for k, x in enumerate(plain) if not x]
        for k in rest:
            if len(units[k]) > LEAF:
                ids = self.long_chunk(units[k])
                coded[k], said[k] = ids.tobytes(), self.spoken(ids)
        rest = [k for k in rest if len(units[k]) <= LEAF]
        for at in range(0, len(rest), 4096):
            own = rest[at : at + 4096]
            enc = self.tok.encode([units[k].decode() for k in own], is_pretokenized=True, add_special_tokens=False)
            ids = np.array(enc.ids, dtype="<u4")
            ends = np.searchsorted(np.array(enc.word_ids, dtype=np.int64), np.arange(len(own)), "right")
            a = 0
            for k, b in zip(own, ends.tolist()):
                coded[k], said[k] = ids[a:b].tobytes(), self.spoken(ids[a:b])
                a = b
        return coded, said

    def coded(self, column: pa.Array, decoded: bool = True) -> tuple[np.ndarray, np.ndarray, bytes, np.ndarray]:
        """All ids of a column end to end with the offsets of its rows, and the same of the decoded bytes, where
        each row has one space too many at its end. Each distinct piece or whole chunk of the column is looked up once."""
        if not self.apart:
            enc = self.tok.encode_batch([t.decode() for t in cut(column)], add_special_tokens=False)
            ids = [np.array(e.ids, dtype="<u4") for e in enc]
            said = [self.spoken(i) + b" " if decoded and len(i) else b"" for i in ids]
            return np.concatenate([np.zeros(0, "<u4"), *ids]), offsets([len(i) for i in ids]), b"".join(said), offsets([len(x) for x in said])
        buf, offs = text_buffer(column)
        starts, ends, _ = word_spans(buf, offs)
        buf, starts, ends, before, plain = plain_pieces(buf, offs, starts, ends)
        names, first, which = np.unique(self.naming.words(buf, starts, ends), return_index=True, return_inverse=True)
        apart, raw = same_bytes(buf, starts, ends, first[which]), buf.tobytes()
        if not apart:  # two share a name
            places: dict[bytes, int] = {}
            which = np.array([places.setdefault(raw[a:b], len(places)) for a, b in zip(starts.tolist(), ends.tolist())], np.int64)
            first = np.unique(which, return_index=True)[1]
        begin, size = starts[first], (ends - starts)[first]
        known = self.known.find(names, at := lanes(buf), begin, size) if apart else np.full(len(first), -1, np.int64)
        rest = np.flatnonzero(known < 0)
        held = self.at.find(names[rest], at, begin[rest], size[rest]) if apart else known
        whole, unseen = rest[held >= 0], rest[held < 0]
        units = [raw[a:b] for a, b in zip(begin[unseen].tolist(), (begin + size)[unseen].tolist())]
        plain = plain[first[unseen]]
        fresh = self.learn(units, plain.tolist())
        out = []
        for k in (1, 2) if decoded else (1,):
            flat, n, to = [], np.zeros(len(first), np.int64), np.zeros(len(first), np.int64)
            for store, some, place in ((self.known, np.flatnonzero(known >= 0), known[known >= 0]), (self.at, whole, held[held >= 0])):
                n[some], to[some] = store.size[k][place], store.at[k][place] + sum(map(len, flat))
                flat.append(store.flat[k])
            n[unseen] = np.array(list(map(len, fresh[k - 1])), np.int64) // (4 if k == 1 else 1)
            to[unseen] = np.cumsum(n[unseen]) - n[unseen] + sum(map(len, flat))
            flat.append(np.frombuffer(b"".join(fresh[k - 1]), "<u4" if k == 1 else np.uint8))
            if k == 2:  # a space after each that is not empty
                flat, n, to = spaced(np.concatenate(flat), n, to)
            out.append(gathered(flat if k == 2 else np.concatenate(flat), n, to, which))
        if apart:
            for store, some in ((self.known, plain), (self.at, ~plain & (size[unseen] <= SHORT))):
                some = np.flatnonzero(some)
                store.add(names[unseen[some]], *([x[i] for i in some.tolist()] for x in (units, *fresh)))
        (ids, to), (said, upto) = out if decoded else (*out, (np.zeros(0, np.uint8), np.zeros(len(which) + 1, np.int64)))
        return ids, to[before], said.tobytes(), upto[before]

    def encode(self, batch: list[bytes], decoded: bool = True) -> Iterator[tuple[bytes, bytes]]:
        """Little-endian 32-bit ids, and the decoded text, of each UTF-8 text."""
        ids, to, said, upto = self.coded(pa.array(batch, pa.large_binary()), decoded)
        for i in range(len(batch)):
            yield ids[to[i] : to[i + 1]].tobytes(), said[upto[i] : max(upto[i], upto[i + 1] - 1)]


def offsets(lengths: list[int]) -> np.ndarray:
    return np.concatenate([np.zeros(1, np.int64), np.cumsum(np.array(lengths, dtype=np.int64))])


def gathered(flat: np.ndarray, size: np.ndarray, at: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values that begin in `flat` at at[which], size[which] of each, end to end, and the offset of each."""
    n = size[which]
    to = np.concatenate([np.zeros(1, np.int64), np.cumsum(n)])
    return flat[np.arange(to[-1]) + np.repeat(at[which] - to[:-1], n)], to


def spaced(flat: np.ndarray, size: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The same values end to end, those that are not empty with a space behind them."""
    own, to = gathered(flat, size, at, np.arange(len(size)))
    some = size > 0
    n = size + some
    out, begin = np.full(int(n.sum()), 32, np.uint8), np.cumsum(n) - n
    out[np.arange(len(own)) + np.repeat(begin - to[:-1], size)] = own
    return out, n, begin


@cache
def coder(path: str, said: bool = True, remembered: int | None = None, parts: int | None = None) -> Coder:
    return Coder(path, said, remembered, parts)


def cut(column: pa.Array) -> list[bytes]:
    """The texts of a column as bytes."""
    buf, offs = text_buffer(column)
    raw = buf.tobytes()
    return [raw[a:b] for a, b in zip(offs[:-1].tolist(), offs[1:].tolist())]


def digest(x: bytes) -> str:
    return hashlib.sha256(x).hexdigest()


OUT = "doc_id long, n_tokens long, ids binary, ids_sha256 string, decoded_sha256 string"


def results(keys: list, coded: list[tuple[bytes, bytes]], with_ids: bool) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array(keys, pa.int64()), pa.array([len(i) // 4 for i, _ in coded], pa.int64()), pa.array([i if with_ids else None for i, _ in coded], pa.binary()), pa.array([digest(i) for i, _ in coded], pa.string()), pa.array([digest(d) for _, d in coded], pa.string())],
        names=["doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256"],
    )


def spread(long: DataFrame, path: str, with_ids: bool) -> DataFrame:
    """Texts of any length: white-space segments and halves of unsplit pieces are encoded as rows of their own."""

    def opened(batches):
        c = coder(path)
        for batch in batches:
            for row, key, text in zip(batch.column("row").to_pylist(), batch.column("doc_id").to_pylist(), cut(batch.column("text"))):
                out, held, size = [], [], 0

                def flush():
                    nonlocal held, size
                    if held:
                        out.append((0, -1, True, b" ".join(held)))
                        held, size = [], 0

                for chunk in text.split() if c.apart else [text]:
                    if len(chunk) > LEAF and c.apart:
                        flush()
                        for k, (special, piece) in enumerate(c.parts(chunk.decode())):
                            halves = c.halves(piece) if special < 0 else [str(special)]
                            out += [(1 if special < 0 else 2, len(out) + 1 if special < 0 else -1, h == len(halves) - 1, x.encode()) for h, x in enumerate(halves)]
                            for h in range(len(halves)):  # all halves of a piece carry the number of its first
                                kind, _, last, x = out[-len(halves) + h]
                                out[-len(halves) + h] = (kind, len(out) - len(halves), last, x)
                    else:
                        held.append(chunk)
                        size += len(chunk) + 1
                        if size >= SEGMENT:
                            flush()
                flush()
                out = out or [(0, -1, True, b"")]
                for at in range(0, len(out), 4096):
                    own = out[at : at + 4096]
                    n = len(own)
                    yield pa.RecordBatch.from_arrays([pa.array([row] * n, pa.int64()), pa.array([key] * n, pa.int64()), pa.array(range(at, at + n), pa.int64()), pa.array([x[0] for x in own], pa.int32()), pa.array([x[1] for x in own], pa.int64()), pa.array([x[2] for x in own], pa.bool_()), pa.array([x[3] for x in own], pa.binary())], names=["row", "doc_id", "part", "kind", "piece", "last", "body"])

    def coded(batches):
        c = coder(path)
        for batch in batches:
            ids, covers = [], []
            for kind, last, body in zip(batch.column("kind").to_pylist(), batch.column("last").to_pylist(), batch.column("body").to_pylist()):
                if kind == 0:
                    ids.append(next(c.encode([body], False))[0])
                    covers.append(b"")
                elif kind == 1:
                    got = np.array(c.leaf(body.decode(), last), dtype="<u4").reshape(-1, 2)
                    ids.append(got[:, 0].tobytes())
                    covers.append(got[:, 1].tobytes())
                else:
                    ids.append(np.array([int(body)], dtype="<u4").tobytes())
                    covers.append(b"")
            body = pa.array([x if k == 1 else b"" for k, x in zip(batch.column("kind").to_pylist(), batch.column("body").to_pylist())], pa.binary())
            yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in ("row", "doc_id", "part", "kind", "piece")), body, pa.array(ids, pa.binary()), pa.array(covers, pa.binary())], names=["row", "doc_id", "part", "kind", "piece", "body", "ids", "covers"])

    def closed(table: pa.Table) -> pa.Table:
        c = coder(path)
        rows = sorted(table.to_pylist(), key=lambda r: r["part"])
        out, at = [], 0
        while at < len(rows):
            r = rows[at]
            upto = at + 1
            if r["kind"] == 1:
                while upto < len(rows) and rows[upto]["kind"] == 1 and rows[upto]["piece"] == r["piece"]:
                    upto += 1
                own = rows[at:upto]
                leaves = [list(zip(np.frombuffer(x["ids"], "<u4").tolist(), np.frombuffer(x["covers"], "<u4").tolist())) for x in own]
                out.append(np.array([i for i, _ in c.tree("".join(x["body"].decode() for x in own), leaves, True)], dtype="<u4").tobytes())
            else:
                out.append(r["ids"])
            at = upto
        ids = b"".join(out)
        return pa.Table.from_batches([results([rows[0]["doc_id"]], [(ids, c.spoken(np.frombuffer(ids, "<u4")))], with_ids)])

    parts = long.withColumn("row", F.monotonically_increasing_id()).mapInArrow(opened, "row long, doc_id long, part long, kind int, piece long, last boolean, body binary")
    done = parts.repartition("row", "part").mapInArrow(coded, "row long, doc_id long, part long, kind int, piece long, body binary, ids binary, covers binary")
    return done.groupBy("row").applyInArrow(closed, OUT)


def encode_texts(docs: DataFrame, path: str = WORD_BPE, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """One row per row of `docs`: doc_id, n_tokens, ids (little-endian 32-bit, null unless asked for) and two digests.

    ids_sha256 is of the ids, decoded_sha256 of the text that they decode to, special tokens kept. A null text
    is empty and has no ids; a null id stays null; repeated rows are each encoded; other columns are ignored.
    """
    rows = texts(docs, id_col, text_col)

    def run(batches):
        c = coder(path)
        for batch in pieces(batches, most=BATCH):
            yield results(batch.column("doc_id").to_pylist(), list(c.encode(cut(batch.column("text")))), with_ids)

    size = F.octet_length("text")
    return rows.where(size <= LONG_TEXT).mapInArrow(run, OUT).unionByName(spread(rows.where(size > LONG_TEXT), path, with_ids))


def decode_ids(coded: DataFrame, path: str = WORD_BPE, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(doc_id, text): the text of each row's ids, special tokens kept; null ids give an empty text."""

    def run(batches):
        c = coder(path)
        for batch in batches:
            said = [c.spoken(np.frombuffer(x or b"", "<u4")).decode() for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(said, pa.string())], names=["doc_id", "text"])

    return coded.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col).alias("ids")).mapInArrow(run, "doc_id long, text string")


def op2_bpe(spark, sf_dir):
    return encode_texts(load(spark, sf_dir, "documents"), with_ids=False).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
