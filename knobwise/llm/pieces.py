"""Piece encoding with seeded merge-dropout, and lossless decoding.

The vocabulary is that of a trained merge-type piece model, read from a path.
Encoding follows the agenda of such models: of all adjacent pairs that form a
piece, the one with the best score merges first, the leftmost of equals. With
dropout, a candidate merge is skipped for good when a keyed hash of the document's
id, the word's position in it and the candidate's span falls below the rate, so
reruns agree, whatever the partitioning, while every occurrence of a word is cut by
draws of its own.

No piece of these vocabularies runs on from a letter into a word mark, which is
checked on loading; a text therefore falls into words that are segmented on their
own, many at a time: all words of like length merge in lockstep on arrays. Words
longer than LONG go through a heap instead. What is remembered of a word are its
segmentations by the set of merges skipped, with the merges that each of them came
to consider; an occurrence draws for those, and takes one over only if its own
draws skip the very same.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import held_in_worker, lean, slices, table

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
#: Stands for a word mark that the text itself contains; no valid text holds a lone surrogate.
OWN_MARK = "\udfff"
NEVER = np.int32(2**31 - 1)
LONG = 64
#: Segmentations that a worker remembers, and bytes of text that it handles at a time.
REMEMBERED, SLICE_BYTES = 100_000, 1 << 18
#: Characters of words, with the gaps up to the longest, that merge in lockstep.
CELLS = 1 << 17


@dataclass
class Vocabulary:
    """Arrays of a piece model: single characters, mergeable pairs, byte pieces."""

    char_id: np.ndarray
    byte_id: np.ndarray
    merged: np.ndarray
    keys: np.ndarray
    probes: int
    order: np.ndarray
    raw: list[bytes]
    raw_bytes: np.ndarray
    raw_at: np.ndarray
    raw_n: np.ndarray
    alone: str

    @staticmethod
    def load(model: bytes) -> Vocabulary:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        n = sp.get_piece_size()
        plain = [not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)) for i in range(n)]
        pieces = [sp.id_to_piece(i) for i in range(n)]
        if any(ok and re.search(f"[^{MARK}]{MARK}", p) for ok, p in zip(plain, pieces, strict=True)):
            raise ValueError("a piece crosses from one word into the next")
        ids = {p: i for i, (ok, p) in enumerate(zip(plain, pieces, strict=True)) if ok}
        byte_id = np.full(256, -1, np.int32)
        for i in range(n):
            if sp.is_byte(i):
                byte_id[int(pieces[i][3:5], 16)] = i
        if (byte_id < 0).any():
            raise ValueError("the model lacks byte pieces, so it can't be lossless")
        char_id = np.full(0x110000, -1, np.int32)
        for p, i in ids.items():
            if len(p) == 1:
                char_id[ord(p)] = i
        char_id[ord(OWN_MARK)] = -1
        pairs = [(ids[p[:k]], ids[p[k:]], i) for p, i in ids.items() for k in range(1, len(p)) if p[:k] in ids and p[k:] in ids]
        # better scores come first; equal scores share a rank
        scores = np.array([sp.get_score(i) for i in range(n)])
        order = np.unique(-scores, return_inverse=True)[1].astype(np.int32)
        keys, merged, probes = _hash_table(pairs)
        inside = {c for p in ids if len(p) > 1 for c in p}
        alone = "".join(c for c in "\n\t\r" if c not in inside)
        raw = [p.replace(MARK, " ").encode() if ok else b"" for ok, p in zip(plain, pieces, strict=True)]
        for b, i in enumerate(byte_id):
            raw[i] = bytes([b])
        raw_n = np.array([len(x) for x in raw])
        return Vocabulary(char_id, byte_id, merged, keys, probes, order, raw, np.frombuffer(b"".join(raw), np.uint8), np.cumsum(raw_n) - raw_n, raw_n, alone)

    def pair(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Ids of the pieces that a and b form together, -1 where there is none."""
        key = (a.astype(np.int64) << 32) | b
        key[(a < 0) | (b < 0)] = -2
        at = _slot(key, len(self.keys))
        got = self.keys[at]
        out = np.where(got == key, self.merged[at], np.int32(-1))
        todo = np.flatnonzero((got != key) & (got != -1) & (key >= 0))
        for _ in range(self.probes - 1):
            if not len(todo):
                break
            at[todo] = (at[todo] + 1) & (len(self.keys) - 1)
            got = self.keys[at[todo]]
            hit = got == key[todo]
            out[todo[hit]] = self.merged[at[todo[hit]]]
            todo = todo[~hit & (got != -1)]
        return out


def _slot(key: np.ndarray, size: int) -> np.ndarray:
    mixed = key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return (mixed >> np.uint64(64 - (size.bit_length() - 1))).astype(np.int64)


def _hash_table(pairs: list[tuple[int, int, int]]) -> tuple[np.ndarray, np.ndarray, int]:
    """Open addressing over a power of two at least eight times as large; the longest probe."""
    size = 1 << max(4, (8 * len(pairs)).bit_length())
    keys, merged, longest = np.full(size, -1, np.int64), np.full(size, -1, np.int32), 1
    wanted = np.array([(a << 32) | b for a, b, _ in pairs], np.int64)
    for key, at, (_, _, piece) in zip(wanted.tolist(), _slot(wanted, size).tolist(), pairs, strict=True):
        probe = 1
        while keys[at] not in (-1, key):
            at, probe = (at + 1) & (size - 1), probe + 1
        keys[at], merged[at], longest = key, piece, max(longest, probe)
    return keys, merged, longest


def span_mix(start: np.ndarray, middle: np.ndarray, end: np.ndarray) -> np.ndarray:
    return (start.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)) ^ (middle.astype(np.uint64) * np.uint64(0xA0761D6478BD642F)) ^ (end.astype(np.uint64) * np.uint64(0xE7037ED1A0B428DB))


def drawn(x: np.ndarray, rate: float) -> np.ndarray:
    """Whether a merge is dropped, from the word's key mixed with the span; changes x."""
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0x94D049BB133111EB)
    return (x >> np.uint64(11)) < np.uint64(int(rate * (1 << 53)))


def skipped(word_key: np.ndarray, start: np.ndarray, middle: np.ndarray, end: np.ndarray, rate: float) -> np.ndarray:
    """Whether the merge of characters start..middle with middle..end is dropped: a keyed hash below the rate."""
    return drawn(word_key ^ span_mix(start, middle, end), rate)


def word_keys(words: list[str], seed: int) -> np.ndarray:
    return np.array([xxhash.xxh64_intdigest(w.encode("utf-8", "surrogatepass"), seed & (2**63 - 1)) for w in words], np.uint64)


def _symbols(v: Vocabulary, points: np.ndarray) -> np.ndarray:
    """Ids of characters; unknown ones as -2 - code point."""
    ids = v.char_id[points]
    return np.where(ids >= 0, ids, -2 - points)


def _spell(v: Vocabulary, symbols: list[int]) -> list[int]:
    if min(symbols, default=0) >= 0:
        return symbols
    out: list[int] = []
    for s in symbols:
        if s >= 0:
            out.append(s)
        else:
            char = chr(-2 - s)
            out.extend(v.byte_id[list((MARK if char == OWN_MARK else char).encode())].tolist())
    return out


#: Place of a character that an earlier one of its piece has taken over.
TAKEN = np.int32(-1)


def lockstep(v: Vocabulary, flat: np.ndarray, lens: np.ndarray, keys: np.ndarray, rate: float, gone: np.ndarray | None = None, note: list | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Segment words of like length together: in each step every word makes its best merge.

    ``flat`` holds the symbols of all words; the result is the same, merged, with the
    number of symbols of each word. A word's symbols stay where their first character
    is, with links to their neighbours, so a step touches the merged places only.
    With ``note``, the merges skipped are those of ``gone`` (sorted codes of word and
    span) instead of drawn ones, and the codes of all others considered are added to it.
    """
    n, width = len(lens), int(lens.max())
    lens = lens.astype(np.int32)
    inside = np.arange(width) < lens[:, None]
    sym = np.full((n, width), TAKEN, np.int32)
    sym[inside] = flat
    place = np.arange(width, dtype=np.int32)
    right = np.tile(place + 1, (n, 1)).ravel()
    left = np.tile(place - 1, (n, 1)).ravel()
    piece, rank = np.full(n * width, -1, np.int32), np.full((n, width), NEVER, np.int32)
    sym, ranks = sym.ravel(), rank.ravel()

    def offer(r: np.ndarray, i: np.ndarray) -> None:
        """Look up the pair that starts at place i of row r, where a next symbol is."""
        f = r * width + i
        j = right[f]
        got = v.pair(sym[f], sym[r * width + j])
        piece[f] = got
        order = np.where(got >= 0, v.order[got], NEVER)
        if (rate > 0 or note is not None) and len(r):
            some = np.flatnonzero(got >= 0)
            rs, start, middle = r[some], i[some], j[some]
            end = right[rs * width + middle]
            if note is None:
                lost = skipped(keys[rs], start, middle, end, rate)
            else:
                codes = (rs.astype(np.int64) << 21) | start | (middle << 7) | (end << 14)
                lost = gone[np.minimum(np.searchsorted(gone, codes), len(gone) - 1)] == codes if len(gone) else np.zeros(len(codes), bool)
                note.append(codes[~lost])
            order[some[lost]] = NEVER
        ranks[f] = order

    if width > 1:
        offer(*np.nonzero(inside[:, 1:]))
    live = np.arange(n)
    while len(live):
        some = rank[live] if len(live) < n else rank
        at = some.argmin(axis=1)
        open_ = some[np.arange(len(live)), at] < NEVER
        live, at = live[open_], at[open_]
        f = live * width + at
        j = right[f].astype(np.int64)
        g = live * width + j
        sym[f], sym[g], ranks[g] = piece[f], TAKEN, NEVER
        after = right[g]
        right[f] = after
        more = after < lens[live]
        left[(live * width + after)[more]] = at[more]
        ranks[f[~more]] = NEVER
        before = left[f]
        led = before >= 0
        offer(np.concatenate([live[more], live[led]]), np.concatenate([at[more], before[led].astype(np.int64)]))
    kept = sym != TAKEN
    return sym[kept], kept.reshape(n, width).sum(axis=1)


def runs(at: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The places at..at+n of all runs, one after another."""
    ends = np.cumsum(n)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(at - (ends - n), n)


def spell(v: Vocabulary, flat: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of words with unknown characters replaced by their byte pieces."""
    odd = np.flatnonzero(flat < 0)
    if not len(odd):
        return flat, counts
    codes, which = np.unique(flat[odd], return_inverse=True)
    spelt = [v.byte_id[list((MARK if -2 - c == ord(OWN_MARK) else chr(-2 - c)).encode())] for c in codes.tolist()]
    sizes = np.array([len(x) for x in spelt])
    n, at = np.ones(len(flat), np.int64), np.arange(len(flat))
    n[odd], at[odd] = sizes[which], len(flat) + (np.cumsum(sizes) - sizes)[which]
    owner = np.repeat(np.arange(len(counts)), counts)
    return np.concatenate([flat, *spelt])[runs(at, n)], np.bincount(owner, n, len(counts)).astype(np.int64)


def agenda(v: Vocabulary, word: str | np.ndarray, key: np.uint64, rate: float) -> list[int]:
    """One word (text or code points) of any length with a heap of candidate merges, best score first, then leftmost."""
    flat = _symbols(v, code_points([word]) if isinstance(word, str) else word)
    sym, n = flat.tolist(), len(flat)
    right, left = list(range(1, n + 1)), list(range(-1, n - 1))
    end = list(range(1, n + 1))
    heap: list[tuple[int, int, int, int, int]] = []

    def offer(at: np.ndarray) -> None:
        nxt = np.array([right[i] for i in at], np.int64)
        at, nxt = at[nxt < n], nxt[nxt < n]
        if not len(at):
            return
        got = v.pair(np.array([sym[i] for i in at], np.int32), np.array([sym[i] for i in nxt], np.int32))
        ends = np.array([end[i] for i in nxt], np.int64)
        ok = got >= 0
        if rate > 0:
            ok &= ~skipped(np.full(len(at), key, np.uint64), at, nxt, ends, rate)
        for i, j, e, p in zip(at[ok].tolist(), nxt[ok].tolist(), ends[ok].tolist(), got[ok].tolist(), strict=True):
            heapq.heappush(heap, (int(v.order[p]), i, j, e, p))

    offer(np.arange(n))
    while heap:
        _, i, j, e, p = heapq.heappop(heap)
        if sym[i] is None or right[i] != j or end[j] != e:
            continue
        sym[i], sym[j], end[i], right[i] = p, None, e, right[j]
        if right[j] < n:
            left[right[j]] = i
        offer(np.array([k for k in (left[i], i) if k >= 0]))
    return _spell(v, [s for s in sym if s is not None])


def _alike(lens: np.ndarray) -> Iterator[np.ndarray]:
    """Indexes of words of like length, some at a time."""
    for low, high in ((0, 6), (6, 10), (10, 16), (16, 28), (28, LONG)):
        pick = np.flatnonzero((lens > low) & (lens <= high))
        for k in range(0, len(pick), CELLS // high):
            yield pick[k : k + CELLS // high]


def segment_points(v: Vocabulary, points: np.ndarray, lens: np.ndarray, keys: np.ndarray, rate: float) -> tuple[np.ndarray, np.ndarray]:
    """Token ids, one word after another, and their number for words given as code points in a row; each draws by its key."""
    begin = np.cumsum(lens) - lens
    got, owners, sizes = [np.zeros(0, np.int32)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for some in _alike(lens):
        flat, counts = spell(v, *lockstep(v, _symbols(v, points[runs(begin[some], lens[some])]), lens[some], keys[some], rate))
        got.append(flat)
        owners.append(some)
        sizes.append(counts)
    for i in np.flatnonzero(lens > LONG).tolist():
        ids = np.array(agenda(v, points[begin[i] : begin[i] + lens[i]], keys[i], rate), np.int32)
        got.append(ids)
        owners.append(np.array([i]))
        sizes.append(np.array([len(ids)]))
    owner, size = np.concatenate(owners), np.concatenate(sizes)
    at, n = np.zeros(len(lens), np.int64), np.zeros(len(lens), np.int64)
    at[owner], n[owner] = np.cumsum(size) - size, size
    return np.concatenate(got)[runs(at, n)], n


def code_points(texts: list[str]) -> np.ndarray:
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int32)


def segment(v: Vocabulary, words: list[str], seed: int, rate: float) -> list[bytes]:
    """Token ids of each word as bytes of int32; the keys of their draws are hashes of the words."""
    ids, n = segment_points(v, code_points(words), np.array([len(w) for w in words]), word_keys(words, seed), rate)
    return [x.tobytes() for x in np.split(ids, np.cumsum(n)[:-1])]


def doc_key(doc_id, seed: int) -> int:
    return xxhash.xxh64_intdigest(str(doc_id), seed & (2**63 - 1))


def position_keys(docs: list[int], counts: list[int]) -> np.ndarray:
    """A key for each word of each document, of the document's key and the word's position."""
    n = np.array(counts, np.int64)
    position = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    x = np.repeat(np.array(docs, np.uint64), n) + (position.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Ragged:
    """Runs of values of growing number, in one array."""

    def __init__(self, kind: type):
        self.data, self.at, self.n, self.used = np.zeros(1024, kind), np.zeros(0, np.int64), np.zeros(0, np.int64), 0

    def add(self, flat: np.ndarray, n: np.ndarray) -> None:
        while self.used + len(flat) > len(self.data):
            self.data = np.concatenate([self.data, np.zeros_like(self.data)])
        self.data[self.used : self.used + len(flat)] = flat
        self.at, self.n = np.concatenate([self.at, self.used + np.cumsum(n) - n]), np.concatenate([self.n, n])
        self.used += len(flat)

    def take(self, i: np.ndarray) -> np.ndarray:
        return self.data[runs(self.at[i], self.n[i])]

    def keep(self, i: np.ndarray) -> None:
        flat, n = self.take(i), self.n[i]
        self.__init__(self.data.dtype.type)
        self.add(flat, n)


class Places:
    """64-bit keys (not 0) to places, by open addressing on arrays."""

    def __init__(self, room: int):
        self.keys, self.values = np.zeros(room, np.uint64), np.full(room, -1, np.int32)
        self.shift, self.mask = np.uint64(64 - (room.bit_length() - 1)), room - 1

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The places of keys, -1 for those not there."""
        at = (keys >> self.shift).astype(np.int64)
        got = self.keys[at]
        out = np.where(got == keys, self.values[at], np.int32(-1))
        todo = np.flatnonzero((got != keys) & (got != 0))
        while len(todo):
            at[todo] = (at[todo] + 1) & self.mask
            got = self.keys[at[todo]]
            hit = got == keys[todo]
            out[todo[hit]] = self.values[at[todo[hit]]]
            todo = todo[~hit & (got != 0)]
        return out

    def put(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Add distinct keys that are not there yet."""
        at, todo = (keys >> self.shift).astype(np.int64), np.arange(len(keys))
        while len(todo):
            free = todo[self.keys[at[todo]] == 0]
            self.keys[at[free]] = keys[free]  # of several on one place the last stays
            todo = todo[self.keys[at[todo]] != keys[todo]]
            at[todo] = (at[todo] + 1) & self.mask
        self.values[at] = values


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return np.maximum(x, np.uint64(1))


class Encoder:
    """Encodes texts with a memory of segmentations: nodes, one per word and set of merges skipped on the way.

    A node holds the word's ids under these skips and the other merges considered. A
    word's first node has no skips; the child of a node under a mask skips the
    considered merges of that mask too. Only what is met a second time becomes a node,
    and beyond REMEMBERED nodes the half that was used least is forgotten. Nodes are
    found by 64-bit hashes of word and masks; texts that don't decode to
    themselves, for two words of one hash, are encoded without the memory.
    """

    #: Most considered merges of a node, as bits of a mask; words with more are segmented on their own.
    BITS = 62
    #: Bits of hashes for what was met before, and how many occurrences draw at a time.
    SEEN, CHUNK = 22, 1 << 14

    def __init__(self, v: Vocabulary, seed: int, rate: float):
        self.v, self.seed, self.rate = v, seed, rate
        self.key, self.hits, self.child = np.zeros(0, np.uint64), np.zeros(0, np.int64), 0
        self.points, self.ids, self.spans, self.mixes, self.skips = Ragged(np.int32), Ragged(np.int32), Ragged(np.int32), Ragged(np.uint64), Ragged(np.int32)
        self.places = Places(1 << (2 * REMEMBERED - 1).bit_length())
        self.seen, self.marked = np.zeros(1 << self.SEEN, bool), 0

    def _again(self, keys: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Which of distinct keys have been met before or more than once now; marks all."""
        at = (keys >> np.uint64(64 - self.SEEN)).astype(np.int64)
        out = self.seen[at] | (counts > 1)
        self.marked += int((~out).sum())
        if self.marked > len(self.seen) // 2:
            self.seen[:] = False
            self.marked = 0
        self.seen[at] = True
        return out

    def _forget(self) -> None:
        """Keep the nodes used most; a parent is used as often as its children at least."""
        stay = np.flatnonzero(self.hits > np.partition(self.hits, len(self.hits) // 2)[len(self.hits) // 2])
        for x in (self.points, self.ids, self.spans, self.mixes, self.skips):
            x.keep(stay)
        self.key, self.hits = self.key[stay], self.hits[stay] // 2
        self.places = Places(len(self.places.keys))
        self.places.put(self.key, np.arange(len(stay), dtype=np.int32))

    def _add(self, keys: np.ndarray, points: np.ndarray, lens: np.ndarray, skips: np.ndarray, n_skips: np.ndarray) -> None:
        """New nodes for words (code points in a row) under skips (codes of spans in a row)."""
        begin, skipped_at = np.cumsum(lens) - lens, np.cumsum(n_skips) - n_skips
        first = len(self.key)
        for some in _alike(lens):
            own, n = points[runs(begin[some], lens[some])], n_skips[some]
            lost = skips[runs(skipped_at[some], n)]
            gone = np.sort(lost | (np.repeat(np.arange(len(some)), n) << 21))
            note = [np.zeros(0, np.int64)] if self.rate > 0 else None
            flat, counts = spell(self.v, *lockstep(self.v, _symbols(self.v, own), lens[some], np.zeros(len(some), np.uint64), 0.0, gone, note))
            codes = np.sort(np.concatenate(note)) if note else np.zeros(0, np.int64)
            considered = np.bincount(codes >> 21, minlength=len(some))
            codes &= (1 << 21) - 1
            self.key = np.concatenate([self.key, keys[some]])
            self.points.add(own, lens[some])
            self.ids.add(flat, counts)
            self.spans.add(codes, considered)
            self.mixes.add(span_mix(codes & 127, (codes >> 7) & 127, codes >> 14), considered)
            self.skips.add(lost, n)
        self.hits = np.concatenate([self.hits, np.zeros(len(self.key) - first, np.int64)])
        self.places.put(self.key[first:], np.arange(first, len(self.key), dtype=np.int32))

    def _masks(self, node: np.ndarray, keys: np.ndarray) -> np.ndarray:
        """For occurrences at nodes with considered merges: which of these their draws skip, as bits."""
        out = np.zeros(len(node), np.int64)
        for k in range(0, len(node), self.CHUNK):
            n = self.mixes.n[node[k : k + self.CHUNK]]
            first = np.cumsum(n) - n
            x = self.mixes.take(node[k : k + self.CHUNK])
            x ^= np.repeat(keys[k : k + self.CHUNK], n)
            lost = np.flatnonzero(drawn(x, self.rate))
            owner = np.searchsorted(first, lost, side="right") - 1
            # each bit is added once, so adding is setting
            np.add.at(out, k + owner, np.int64(1) << (lost - first[owner]))
        return out

    def _walk(self, node: np.ndarray, chain: np.ndarray, keys: np.ndarray) -> np.ndarray:
        """Move each occurrence, in place, to the node of its own draws; returns those without one, which are to be segmented on their own."""
        alone = [np.flatnonzero(node < 0)]
        at = np.flatnonzero(node >= 0)
        while len(at):
            self.hits += np.bincount(node[at], minlength=len(self.hits))
            considered = self.mixes.n[node[at]]
            alone.append(at[considered > self.BITS])
            at = at[(considered > 0) & (considered <= self.BITS)]
            mask = self._masks(node[at], keys[at])
            at, mask = at[mask > 0], mask[mask > 0]
            to_key = _mixed(chain[at] ^ (mask.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))
            to = self.places.find(to_key)
            lack = np.flatnonzero(to < 0)
            new, where, counts = np.unique(to_key[lack], return_index=True, return_counts=True)
            again = self._again(new, counts)
            if again.any():
                some = lack[where[again]]
                parents, bits = node[at[some]], mask[some]
                spans, n = self.spans.take(parents), self.spans.n[parents]
                owner = np.repeat(np.arange(len(some)), n)
                nth = np.arange(len(spans)) - np.repeat(np.cumsum(n) - n, n)
                more = (np.repeat(bits, n) >> nth) & 1 > 0
                old, n_old = self.skips.take(parents), self.skips.n[parents]
                both, owners = np.concatenate([old, spans[more]]).astype(np.int64), np.concatenate([np.repeat(np.arange(len(some)), n_old), owner[more]])
                self._add(new[again], self.points.take(parents), self.points.n[parents], both[np.argsort(owners, kind="stable")], np.bincount(owners, minlength=len(some)))
                self.child += len(some)
                to[lack] = self.places.find(to_key[lack])
            alone.append(at[to < 0])
            at, to, to_key = at[to >= 0], to[to >= 0], to_key[to >= 0]
            node[at], chain[at] = to, to_key
        return np.concatenate(alone)

    def _words(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Code points of all texts with marks, the length of each word, and the number of words of each text."""
        led = [f" {t}" if t else "" for t in texts]
        points = code_points(led)
        sizes = np.array([len(t) for t in led], np.int64)
        points[points == ord(MARK)] = ord(OWN_MARK)
        points[points == 32] = ord(MARK)
        mark, alone = points == ord(MARK), np.zeros(len(points), bool)
        for c in self.v.alone:
            alone |= points == ord(c)
        begins = alone.copy()
        begins[1:] |= alone[:-1] | (mark[1:] & ~mark[:-1])
        text_at = np.cumsum(sizes) - sizes
        begins[text_at[sizes > 0]] = True
        starts = np.flatnonzero(begins)
        return points, np.diff(np.append(starts, len(points))), np.searchsorted(starts, text_at + sizes) - np.searchsorted(starts, text_at)

    @staticmethod
    def _hashes(points: np.ndarray, lens: np.ndarray) -> np.ndarray:
        starts = np.cumsum(lens) - lens
        x = points.astype(np.uint64)
        x *= np.uint64(0x9E3779B97F4A7C15)
        x += (np.arange(len(points)) - np.repeat(starts, lens)).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(29)
        return _mixed(np.add.reduceat(x, starts) ^ (lens.astype(np.uint64) * np.uint64(0xA0761D6478BD642F)))

    def encode_flat(self, texts: list[str | None], docs: list[int], remember: bool = True) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of all texts in a row, and the number of each text's; docs holds the keys of the documents."""
        points, lens, words = self._words(texts)
        if not len(lens):
            return np.zeros(0, np.int32), np.zeros(len(texts), np.int64)
        if len(self.key) > REMEMBERED:
            self._forget()
        keys = position_keys(docs, words.tolist())
        starts, node = np.cumsum(lens) - lens, np.full(len(lens), -1, np.int64)
        if remember:
            hashes = self._hashes(points, lens)
            node[:] = self.places.find(hashes)
            lack = np.flatnonzero((node < 0) & (lens <= LONG))
            new, where, counts = np.unique(hashes[lack], return_index=True, return_counts=True)
            again = self._again(new, counts) if self.rate > 0 else np.ones(len(new), bool)
            some = lack[where[again]]
            if len(some):
                self._add(new[again], points[runs(starts[some], lens[some])], lens[some], np.zeros(0, np.int64), np.zeros(len(some), np.int64))
                node[lack] = self.places.find(hashes[lack])
        if remember and self.rate > 0:
            alone = self._walk(node, hashes, keys)
        else:
            alone = np.flatnonzero(node < 0)
        own, n_own = segment_points(self.v, points[runs(starts[alone], lens[alone])], lens[alone], keys[alone], self.rate)
        node[alone] = 0
        n, at = self.ids.n[node] if len(self.key) else np.zeros(len(node), np.int64), self.ids.at[node] if len(self.key) else np.zeros(len(node), np.int64)
        n[alone], at[alone] = n_own, self.ids.used + np.cumsum(n_own) - n_own
        total = np.concatenate([[0], np.cumsum(n)])
        last = np.cumsum(words)
        return np.concatenate([self.ids.data[: self.ids.used], own])[runs(at, n)], total[last] - total[last - words]

    def encode(self, texts: list[str | None], docs: list[int]) -> list[bytes]:
        """Token ids of each text as bytes of int32."""
        ids, n = self.encode_flat(texts, docs)
        return [x.tobytes() for x in np.split(ids, np.cumsum(n)[:-1])]

    def decode(self, ids: np.ndarray) -> bytes:
        """UTF-8 of the text behind the ids; the mark put before it is taken off."""
        return b"".join(map(self.v.raw.__getitem__, ids.tolist()))[1:]

    def decode_flat(self, ids: np.ndarray, n: np.ndarray) -> list[bytes]:
        """The same for the ids of many texts in a row."""
        size = self.v.raw_n[ids]
        data = self.v.raw_bytes[runs(self.v.raw_at[ids], size)].tobytes()
        ends = np.concatenate([[0], np.cumsum(size)])[np.concatenate([[0], np.cumsum(n)])].tolist()
        return [data[a + 1 : b] for a, b in zip(ends[:-1], ends[1:], strict=True)]


_ENCODERS = held_in_worker("pieces")


def _encoder(held, seed: int, rate: float) -> Encoder:
    """The encoder of this worker; a worker keeps it, and its words, over tasks of this operator."""
    model = held.value
    key = (xxhash.xxh64_intdigest(model), seed, rate)
    if key not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[key] = Encoder(Vocabulary.load(model), seed, rate)
    return _ENCODERS[key]


def encode_pieces(df: DataFrame, model_path: str = MODEL, seed: int = 0, dropout: float = 0.1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id_col, token_ids array<int>, n_tokens and lossless (the ids decode to the very text).

    Dropout is drawn anew for each word of each document, from the seed, the id and
    the word's position; dropout 0 gives the model's usual segmentation. Null and empty texts give no
    tokens and count as lossless. A text of any length is encoded whole. Rows are
    independent of each other; no shuffle. The model file is read on the driver and
    broadcast (half a megabyte for 32,000 pieces).
    """
    with open(model_path, "rb") as f:
        held = df.sparkSession.sparkContext.broadcast(f.read())

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = _encoder(held, seed, dropout)
        for whole in batches:
            for batch in slices(whole, "text", SLICE_BYTES):
                texts, ids = batch.column("text").to_pylist(), batch.column("id")
                docs = [doc_key(i, seed) for i in ids.to_pylist()]
                flat, n = enc.encode_flat(texts, docs)
                same = [b == (t or "").encode() for b, t in zip(enc.decode_flat(flat, n), texts, strict=True)]
                if not all(same):
                    parts = np.split(flat, np.cumsum(n)[:-1])
                    for i in (i for i, ok in enumerate(same) if not ok):
                        parts[i], n[i : i + 1] = enc.encode_flat(texts[i : i + 1], docs[i : i + 1], remember=False)
                        same[i] = enc.decode(parts[i]) == texts[i].encode()
                    flat = np.concatenate(parts)
                counts = n.astype(np.int32)
                offsets = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.astype(np.int32), pa.int32()))
                yield pa.RecordBatch.from_arrays([ids, lists, pa.array(counts), pa.array(same, pa.bool_())], ["id", "token_ids", "n_tokens", "lossless"])
            del whole, batch  # before the next one is read

    id_type = df.schema[id_col].dataType.simpleString()
    out = df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(lean(work, "pieces"), f"id {id_type}, token_ids array<int>, n_tokens int, lossless boolean")
    return out.withColumnRenamed("id", id_col)


def decode_pieces(df: DataFrame, model_path: str = MODEL, id_col: str = "doc_id", ids_col: str = "token_ids") -> DataFrame:
    """id_col and text of arrays of token ids; an empty or null array gives the empty text."""
    with open(model_path, "rb") as f:
        held = df.sparkSession.sparkContext.broadcast(f.read())

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = _encoder(held, 0, 0.0)
        for batch in batches:
            texts = [enc.decode(np.array(x or [], np.int64)).decode() for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(texts, pa.string())], ["id", "text"])

    id_type = df.schema[id_col].dataType.simpleString()
    return df.select(F.col(id_col).alias("id"), F.col(ids_col).alias("ids")).mapInArrow(work, f"id {id_type}, text string").withColumnRenamed("id", id_col)


def naive(v: Vocabulary, word: str, key: np.uint64, rate: float, skip: Callable = skipped) -> list[int]:
    """The same segmentation by scanning all pairs before each merge; for tests."""
    flat = _symbols(v, code_points([word]))
    parts = [(int(s), i, i + 1) for i, s in enumerate(flat.tolist())]
    one = lambda x: np.array([x], np.int64)
    while True:
        best = None
        for k in range(len(parts) - 1):
            (a, s, m), (b, _, e) = parts[k], parts[k + 1]
            p = int(v.pair(one(a).astype(np.int32), one(b).astype(np.int32))[0])
            if p < 0 or rate > 0 and bool(skip(np.array([key], np.uint64), one(s), one(m), one(e), rate)[0]):
                continue
            if best is None or v.order[p] < best[0]:
                best = (v.order[p], k, p)
        if best is None:
            return _spell(v, [s for s, _, _ in parts])
        _, k, p = best
        parts[k : k + 2] = [(p, parts[k][1], parts[k + 1][2])]


def op7_piece_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token ids of every whole text of documents with dropout 0.1, and whether they decode to it; null and empty texts have none."""
    return encode_pieces(table(spark, sf_dir, "documents"))
