"""SentencePiece merge encoding with seeded merge-dropout, and its exact inverse.

Candidate merges are taken from an agenda, best score first and leftmost among equals.  The t-th candidate that is taken
is skipped for good if bit t of a keyed hash of (seed, document, place of the word in it) is set, which has the dropout
rate as its probability; so every occurrence of a word draws anew, and a segmentation depends on nothing but its key.  A
word's segmentations are kept in a tree: a node stands for the candidates skipped so far and knows how many candidates are taken if
no other is skipped, so an occurrence follows its own bits, and only ways that none has gone before are computed.  No
piece joins a blank mark to what precedes it, which is checked when a vocabulary is loaded; so a text can be encoded between its blanks.
"""

from __future__ import annotations

import heapq
import re
import zlib
from functools import lru_cache
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from outerskew.llm.common import trimmed

MARK = "▁"
#: Segmentations that a worker keeps; beyond them it starts anew.
CACHED = 500_000
#: Candidates whose skips one 64-bit hash decides, and binary digits of the dropout rate.
BITS, DIGITS = 64, 16
#: Longest word that is kept in the table and encoded in bulk.
SHORT = 40
_WORDS = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
_M = 0xFFFFFFFFFFFFFFFF


def _mix(x: int) -> int:
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & _M
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & _M
    return x ^ (x >> 31)


def _mix_all(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class MergeCodec:
    def __init__(self, model_path: str, rate: float = 0.1, seed: int = 0):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
        n = sp.get_piece_size()
        self.pieces = [sp.id_to_piece(i) for i in range(n)]
        plain = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.id_of = {self.pieces[i]: i for i in plain}
        if any(MARK in p.lstrip(MARK) for p in self.id_of):
            raise ValueError("a piece joins a blank to what precedes it: texts can't be cut at blanks")
        self.byte_id = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.rank = {i: -sp.get_score(i) for i in plain}
        self.bytes_of_id = [p.replace(MARK, " ").encode("utf-8", "surrogatepass") for p in self.pieces]
        for b, i in enumerate(self.byte_id):
            self.bytes_of_id[i] = bytes((b,))
        self.byte_n = np.array([len(b) for b in self.bytes_of_id], np.int64)
        self.byte_at, self.byte_flat = np.cumsum(self.byte_n) - self.byte_n, np.frombuffer(b"".join(self.bytes_of_id), np.uint8)
        self.rate, self.seed = round(rate * (1 << DIGITS)), seed
        # every way to put a piece together from two: (left, right) -> merged, for bulk encoding.  Characters
        # that are no piece get ids beyond the vocabulary while words are encoded, and merge with nothing.
        pairs = []
        for p, i in self.id_of.items():
            for k in range(1, len(p)):
                a, b = self.id_of.get(p[:k]), self.id_of.get(p[k:])
                if a is not None and b is not None:
                    pairs.append((a << 32 | b, i))
        pairs.sort()
        size = 1 << (max(16, 4 * len(pairs)).bit_length())
        self.shift, self.slots, self.values = 64 - size.bit_length() + 1, np.full(size + 64, -1, np.int64), np.zeros(size + 64, np.int32)
        at = (np.array([k for k, _ in pairs], np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(self.shift)).astype(np.int64) if pairs else []
        self.probes = 1
        for s, (k, v) in zip(at, pairs):
            d = 0
            while self.slots[s + d] >= 0:
                d += 1
            self.slots[s + d], self.values[s + d] = k, v
            self.probes = max(self.probes, d + 1)
        self.char_id = np.full(0x110000, -1, np.int64)
        for p, i in self.id_of.items():
            if len(p) == 1:
                self.char_id[ord(p)] = i
        self.rank_at = np.full(n, np.inf)
        for i, r in self.rank.items():
            self.rank_at[i] = r
        self._clear()

    def _clear(self) -> None:
        """The trees: nodes by number, with their skipped candidates, candidates taken, and ids flat[at : at + n]."""
        self.root: dict[str, int] = {}
        self.child: dict[int, int] = {}
        self.word_of: list[str] = []
        self.skipped, self.taken, self.at, self.n = np.zeros(1 << 14, np.uint64), np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64)
        self.flat, self.used = np.zeros(1 << 16, "<i4"), 0

    def keys(self, document: int, n: int) -> np.ndarray:
        """Keys of a document's n words."""
        base = _mix(self.seed * 0x9E3779B97F4A7C15 + 1 & _M) ^ _mix(document & _M)
        return _mix_all(np.arange(n, dtype=np.uint64) + np.uint64(base))

    def masks(self, keys: np.ndarray, block: int = 0) -> np.ndarray:
        """For each key the skips of candidates 64 * block to 64 * block + 63, as bits that are set with the dropout rate's probability.

        The rate's binary digits, last first: a one adds a random word's bits, a zero takes away those that it lacks.
        """
        out = np.zeros(len(keys), np.uint64)
        for d in range(DIGITS):
            x = _mix_all(keys + np.uint64((block * DIGITS + d + 1) * 0x9E3779B97F4A7C15 & _M))
            out = out | x if self.rate >> d & 1 else out & x
        return out

    def _ids(self, parts) -> tuple:
        """Ids of pieces; characters that are none go to their bytes."""
        out = []
        for p in parts:
            i = self.id_of.get(p)
            if i is None:
                out.extend(self.byte_id[b] for b in p.encode("utf-8", "surrogatepass"))
            else:
                out.append(i)
        return tuple(out)

    def encode_one(self, word: str, key: int | None = None) -> tuple:
        """Ids of a word by the agenda; key: that of its occurrence, None for no dropout."""
        n, taken, masks = len(word), 0, []
        end, prev, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        agenda: list[tuple] = []

        def offer(a: int) -> None:
            b = end[a]
            if b < n:
                i = self.id_of.get(word[a : end[b]])
                if i is not None:
                    heapq.heappush(agenda, (self.rank[i], a, b, end[b], i))

        for a in range(n - 1):
            offer(a)
        while agenda:
            _, a, b, c, i = heapq.heappop(agenda)
            if not (alive[a] and end[a] == b and alive[b] and end[b] == c):
                continue
            if key is not None:
                if taken % BITS == 0:
                    masks.append(int(self.masks(np.array([key], np.uint64), taken // BITS)[0]))
                taken += 1
                if masks[-1] >> (taken - 1) % BITS & 1:
                    continue
            alive[b] = False
            end[a] = c
            if c < n:
                prev[c] = a
            offer(a)
            if prev[a] >= 0:
                offer(prev[a])
        out, a = [], 0
        while a < n:
            out.append(word[a : end[a]])
            a = end[a]
        return self._ids(out)

    def _merged(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Merged ids of neighbours, -1 if they don't merge."""
        key = (a.astype(np.int64) << 32) | b
        s = (key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(self.shift)).astype(np.int64)
        out = np.full(len(a), -1, np.int64)
        for d in range(self.probes):
            hit = self.slots[s + d] == key
            out[hit] = self.values[(s + d)[hit]]
        return out

    def encode_many(self, words: list[str], masks: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids one word after the other, ids of each, candidates taken by each): each round takes every word's best candidate."""
        n = len(self.pieces)
        length = np.fromiter(map(len, words), np.int64, len(words))
        text = "".join(words)
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        tok = self.char_id[points]
        tok = np.where(tok < 0, n + points.astype(np.int64), tok)
        word = np.repeat(np.arange(len(words)), length)
        place = np.arange(len(text))
        taken = np.zeros(len(words), np.int64)

        def offers(i: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            """Merged id and rank of the candidate that joins token i to the next; rank inf if there is none."""
            j = np.minimum(i + 1, len(tok) - 1)
            m = np.where((j > i) & (word[j] == word[i]), self._merged(tok[i], tok[j]), -1)
            return m, np.where(m >= 0, self.rank_at[np.maximum(m, 0)], np.inf)

        done_tok, done_place = [], []
        merged, rank = offers(np.arange(len(tok)))
        while len(tok):
            starts = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
            best = np.minimum.reduceat(rank, starts)
            width = np.diff(np.r_[starts, len(tok)])
            over = np.repeat(np.isinf(best), width)
            if over.any():  # words without a candidate leave
                done_tok.append(tok[over])
                done_place.append(place[over])
                keep = ~over
                tok, word, place, merged, rank = (x[keep] for x in (tok, word, place, merged, rank))
                continue
            at_best = np.flatnonzero(rank == np.repeat(best, width))
            at = at_best[np.r_[True, word[at_best[1:]] != word[at_best[:-1]]]]
            own = word[at]
            skip = (masks[own] >> np.minimum(taken[own], BITS - 1).astype(np.uint64)) & np.uint64(1) > 0
            taken[own] += 1
            rank[at[skip]] = np.inf
            at = at[~skip]
            tok[at] = merged[at]
            keep = np.ones(len(tok), bool)
            keep[at + 1] = False
            moved = at - np.arange(len(at))
            tok, word, place, merged, rank = (x[keep] for x in (tok, word, place, merged, rank))
            changed = np.zeros(len(tok) + 1, bool)
            changed[moved] = changed[moved - 1] = True  # the extra last place takes what lies before the first
            stale = np.flatnonzero(changed[:-1])
            merged[stale], rank[stale] = offers(stale)
        tok, place = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (done_tok, done_place))
        tok = tok[np.argsort(place)]
        count = np.bincount(np.repeat(np.arange(len(words)), length)[place], minlength=len(words)) if len(words) else np.zeros(0, np.int64)
        if (tok >= n).any():  # characters that are no piece go to their bytes
            parts = [(i,) if i < n else tuple(self.byte_id[x] for x in chr(i - n).encode("utf-8", "surrogatepass")) for i in tok.tolist()]
            more = np.fromiter(map(len, parts), np.int64, len(parts))
            count = np.add.reduceat(more, np.cumsum(count) - count) if len(words) else count
            tok = np.fromiter(chain.from_iterable(parts), np.int64)
        return tok.astype("<i4"), count.astype(np.int64), taken

    def _nodes(self, words: list[str], skipped: np.ndarray) -> np.ndarray:
        """Numbers of new nodes for words with their skipped candidates."""
        made = len(self.word_of) + np.arange(len(words))
        for lo in range(0, len(words), 1 << 14):
            part = words[lo : lo + (1 << 14)]
            ids, n, taken = self.encode_many([w if w[:1] == MARK else MARK + w for w in part], skipped[lo : lo + (1 << 14)])
            k = len(self.word_of)
            while k + len(part) > len(self.n):
                self.skipped, self.taken, self.at, self.n = (np.concatenate([x, np.zeros_like(x)]) for x in (self.skipped, self.taken, self.at, self.n))
            while self.used + len(ids) > len(self.flat):
                self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
            own = slice(k, k + len(part))
            self.skipped[own], self.taken[own], self.n[own], self.at[own] = skipped[lo : lo + (1 << 14)], taken, n, self.used + np.cumsum(n) - n
            self.flat[self.used : self.used + len(ids)] = ids
            self.used += len(ids)
            self.word_of += part
        return made

    def _walk(self, names: list[str], which: np.ndarray, masks: np.ndarray | None) -> np.ndarray:
        """The node of each occurrence: names[which] with its mask."""
        new = [w for w in names if w not in self.root]
        self.root.update(zip(new, self._nodes(new, np.zeros(len(new), np.uint64)).tolist()))
        node = np.fromiter(map(self.root.__getitem__, names), np.int64, len(names))[which]
        if masks is None:
            return node
        open_ = np.arange(len(node))
        while len(open_):
            at = node[open_]
            taken = self.taken[at]
            seen = np.where(taken >= BITS, np.uint64(_M), (np.uint64(1) << np.minimum(taken, BITS - 1).astype(np.uint64)) - np.uint64(1))
            more = masks[open_] & seen & ~self.skipped[at]
            keep = more > 0
            open_, at, more = open_[keep], at[keep], more[keep]
            if not len(open_):
                break
            low = more & (~more + np.uint64(1))
            step, back = np.unique(at * BITS + np.bitwise_count(low - np.uint64(1)), return_inverse=True)
            to = [self.child.get(x, -1) for x in step.tolist()]
            lack = [k for k, x in enumerate(to) if x < 0]
            if lack:
                keys = step[lack]
                parent = keys // BITS
                made = self._nodes([self.word_of[p] for p in parent.tolist()], self.skipped[parent] | np.uint64(1) << (keys % BITS).astype(np.uint64)).tolist()
                self.child.update(zip(keys.tolist(), made))
                for k, x in zip(lack, made):
                    to[k] = x
            node[open_] = np.array(to, np.int64)[back]
        return node

    def encode_batch(self, texts: list[str], keys: list[int] | None = None) -> list[np.ndarray]:
        """Ids of whole texts.  keys: each document's key for dropout; None means no dropout.

        Words after a single blank are named without its mark, others as they are; Arrow makes them distinct.
        """
        if len(self.word_of) > CACHED:
            self._clear()
        own: list[list[str] | None] = []
        for t in texts:
            if not t or t[0] == " " or t[-1] == " " or "  " in t or MARK in t:
                own.append([w[1:] if w[:1] == MARK and MARK not in w[1:] and len(w) > 1 else w for w in _WORDS.findall(MARK + t.replace(" ", MARK))] if t else [])
            else:
                own.append(None)
        plain = pc.split_pattern(pa.array([t if x is None else None for t, x in zip(texts, own)], pa.large_string()), " ")
        size = [len(x) if x is not None else n for x, n in zip(own, np.diff(plain.offsets.to_numpy()).tolist())]
        words = pa.chunked_array([plain.flatten(), pa.array([w for x in own if x for w in x], pa.large_string())]).combine_chunks().dictionary_encode()
        names, which = words.dictionary.to_pylist(), words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        # occurrences of plain texts come first, then those of the others; each knows its document
        order = [k for k, x in enumerate(own) if x is None] + [k for k, x in enumerate(own) if x is not None]
        edge = dict(zip(order, np.cumsum([0, *(size[k] for k in order)]).tolist()))
        by_key = None if keys is None else np.concatenate([self.keys(keys[k], size[k]) for k in order]) if order else np.zeros(0, np.uint64)
        masks = None if keys is None else self.masks(by_key)
        long = np.array([len(w) > SHORT for w in names], bool)[which] if len(names) else np.zeros(0, bool)
        node = np.full(len(which), -1, np.int64)
        short = np.flatnonzero(~long)
        kept, at = np.unique(which[short], return_inverse=True)
        node[short] = self._walk([names[k] for k in kept.tolist()], at, None if masks is None else masks[short])
        alone = np.flatnonzero(long | (self.taken[np.maximum(node, 0)] >= BITS if masks is not None else False))
        one = {int(k): np.array(self.encode_one(names[which[k]] if names[which[k]][:1] == MARK else MARK + names[which[k]], None if by_key is None else int(by_key[k])), "<i4") for k in alone.tolist()}
        out = []
        for k, n in enumerate(size):
            part = node[edge[k] : edge[k] + n]
            apart = [x for x in alone[np.searchsorted(alone, edge[k]) : np.searchsorted(alone, edge[k] + n)].tolist()]
            pieces, lo = [], 0
            for x in apart:
                pieces += [self._gather(part[lo : x - edge[k]]), one[x]]
                lo = x - edge[k] + 1
            out.append(np.concatenate([*pieces, self._gather(part[lo:])]) if pieces else self._gather(part))
        return out

    def _gather(self, k: np.ndarray) -> np.ndarray:
        """The ids of nodes, one after the other."""
        n = self.n[k]
        return self.flat[np.arange(int(n.sum())) + np.repeat(self.at[k] - (np.cumsum(n) - n), n)]

    def decoded(self, ids: np.ndarray) -> bytes:
        """UTF-8 of the text of ids, exactly: every text is the decoding of each of its encodings."""
        n = self.byte_n[ids]
        return self.byte_flat[np.arange(int(n.sum())) + np.repeat(self.byte_at[ids] - (np.cumsum(n) - n), n)].tobytes()[1:]

    def decode(self, ids) -> str:
        return self.decoded(np.asarray(ids, np.int64)).decode("utf-8", "surrogatepass")


@lru_cache(4)
def codec(model_path: str, rate: float, seed: int) -> MergeCodec:
    return MergeCodec(model_path, rate, seed)


#: Texts that are encoded at once: at least one, then up to so many characters.
_BULK = 3_000_000


def _bulks(texts):
    start = size = 0
    for k, t in enumerate(texts):
        size += len(t)
        if size >= _BULK:
            yield start, k + 1
            start, size = k + 1, 0
    if start < len(texts):
        yield start, len(texts)


def encode(docs: DataFrame, model_path: str, *, id_col="doc_id", text_col="text", rate: float = 0.1, seed: int = 0, keep_ids: bool = True) -> DataFrame:
    """(doc_id, n_tokens, ids, ids_crc32, decoded_crc32, lossless) for every row, over its whole text.

    ids are the segmentation under merge-dropout keyed by seed, the document's own text and a word's place in it, so equal texts
    are cut alike, reruns agree, and every occurrence of a word draws anew.  decoded_crc32 is taken from the decoded ids; lossless says that decoding gave the
    text.  Null and empty texts have no ids and are lossless.  Texts with the mark U+2581 itself are decoded
    with blanks in its place (the vocabulary can't tell them apart) and say so.  Repeated rows and null ids are kept;
    an empty table gives no rows; other columns are not read.  keep_ids=False leaves out ids.
    """

    @trimmed
    def run(batches):
        c = codec(model_path, rate, seed)
        try:
            yield from encoded(c, batches)
        finally:
            c._clear()  # a worker outlives its task, and the next stage's tasks have no use for the trees

    def encoded(c, batches):
        for b in batches:
            texts = [t or "" for t in b["t"]]
            for lo, hi in _bulks(texts):  # a frame for each, so that what a worker holds is bounded
                part = texts[lo:hi]
                raw = [t.encode("utf-8", "surrogatepass") for t in part]
                rows = []
                for t, ids in zip(raw, c.encode_batch(part, [zlib.crc32(t) for t in raw])):
                    back = c.decoded(ids)
                    rows.append((len(ids), ids if keep_ids else None, zlib.crc32(ids.astype("<u4").tobytes()), zlib.crc32(back), back == t))
                out = pd.DataFrame(rows, columns=["n_tokens", "ids", "ids_crc32", "decoded_crc32", "lossless"])
                out.insert(0, "doc_id", b["doc_id"].to_numpy()[lo:hi])
                yield out if keep_ids else out.drop(columns="ids")

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("t"))
    ids = "ids array<int>, " if keep_ids else ""
    return rows.mapInPandas(run, f"doc_id long, n_tokens long, {ids}ids_crc32 long, decoded_crc32 long, lossless boolean")
