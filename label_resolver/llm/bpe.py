"""BPE encoding and decoding by speculation and verification.

For every distinct word a greedy longest match proposes tokens. The proposal is the true
encoding exactly when each token encodes to itself and each adjacent pair of tokens
encodes to that pair, so all adjacent pairs of a batch are tested together. Only words
with a failing test undergo the merges. Proposals, tests and merges each work on all new
words of a batch at once.
"""

from __future__ import annotations

import hashlib
import heapq
import itertools
import json
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .support import batch_of, give_back, slices

#: Distinct chunks kept per task and generation; bounds memory only.
CACHED_CHUNKS = 120_000

#: Longer words are rare and go one by one, in time that grows with their length alone.
LONG_WORD = 100

_NEVER = 1 << 40
_END = 256  # stands for the end of a word where symbols are bytes

# Characters below U+0250 split alike under every Unicode version in use.
_LATIN_ONLY = re.compile(r"[^\u0000-ɏ]")
# Separators that Python, unlike the vocabulary's pattern, counts as white space.
_RARE = re.compile("[\x1c-\x1f]")
_NUMBERS = "²³¹¼-¾"
_SPACES = "\\t-\\r \u0085 "
_LATIN_WORDS = re.compile(rf"\n|'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_{_NUMBERS}]+|[\d{_NUMBERS}]|(?:[^\w{_SPACES}]|_)+")


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in set(plain) else chr(next(spare)) for b in range(256)]


class HashedMap:
    """Non-negative integer keys to integers by open addressing, looked up for whole arrays."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(4, int(len(keys) * 4).bit_length())
        self.keys, self.values = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits, np.int64)
        left, slot = np.arange(len(keys)), self._slot(keys)
        while len(left):
            free = self.keys[slot] < 0
            self.keys[slot[free]] = keys[left[free]]  # of keys that want one slot the last gets it
            mine = self.keys[slot] == keys[left]
            self.values[slot[mine]] = values[left[mine]]
            left, slot = left[~mine], (slot[~mine] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def get(self, keys: np.ndarray, default: int) -> np.ndarray:
        slot = self._slot(keys)
        held = self.keys[slot]
        out = np.where(held == keys, self.values[slot], default)
        left = np.flatnonzero((held != keys) & (held >= 0))
        while len(left):
            slot[left] = (slot[left] + 1) & ((1 << self.bits) - 1)
            held = self.keys[slot[left]]
            hit = held == keys[left]
            out[left[hit]] = self.values[slot[left[hit]]]
            left = left[~hit & (held >= 0)]
        return out


class WordBpe:
    """A tokenizer file of the word-ending kind."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        vocab: dict[str, int] = model["vocab"]
        suffix: str = model["end_of_word_suffix"]
        self.specials = {a["content"]: a["id"] for a in spec["added_tokens"]}
        size = max(*vocab.values(), *self.specials.values()) + 1
        self.names = [""] * size
        for t, i in (*vocab.items(), *self.specials.items()):
            self.names[i] = t
        self.split_special = re.compile("(" + "|".join(re.escape(s) for s in sorted(self.specials, key=len, reverse=True)) + ")") if self.specials else None
        # What a text must hold to be cut otherwise than at white space.
        self.odd = "|".join(["[\\x1c-\\x1f]", *["".join(f"\\x{{{ord(c):x}}}" for c in t) for t in self.specials]])
        library = Tokenizer.from_file(path)
        self.normalizer, self.pre_tokenizer = library.normalizer, library.pre_tokenizer
        alphabet = byte_alphabet()
        self.to_byte = {ord(c): b for b, c in enumerate(alphabet)}
        self.base = np.array([vocab[c] for c in alphabet], np.int64)
        self.base_end = np.array([vocab[c + suffix] for c in alphabet], np.int64)

        # Merges: rank by pair, and for each token the merge that first makes it.
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        left = np.array([vocab[x] for x, _ in pairs], np.int64)
        right = np.array([vocab[y] for _, y in pairs], np.int64)
        self.made = np.array([vocab[x + y] for x, y in pairs], np.int64)
        self.ranks = HashedMap(left << 20 | right, np.arange(len(pairs)))
        self.left, self.right, self.birth = np.zeros(size, np.int64), np.zeros(size, np.int64), np.full(size, -1, np.int64)
        _, first = np.unique(self.made, return_index=True)
        self.left[self.made[first]], self.right[self.made[first]], self.birth[self.made[first]] = left[first], right[first], first

        # A trie over bytes, with the end of a word as one more symbol.
        edges: dict[int, int] = {}
        ends: dict[int, int] = {}
        spelt = []
        for t, i in vocab.items():
            body = t.removesuffix(suffix) if len(t) > len(suffix) else t
            symbols = [self.to_byte[ord(c)] for c in body] + [_END] * (body != t)
            spelt.append((i, symbols))
            node = 0
            for s in symbols:
                node = edges.setdefault(node << 9 | s, len(edges) + 1)
            ends[node] = i
        self.edge_of, self.rank_of = edges, dict(zip((left << 20 | right).tolist(), range(len(pairs)), strict=True))
        self.edges = HashedMap(np.array([*edges], np.int64), np.array([*edges.values()], np.int64))
        self.token_at = np.full(len(edges) + 1, -1, np.int64)
        self.token_at[[*ends]] = [*ends.values()]

        # Tokens that merging doesn't give back can't stand in a proposal.
        self.steady = np.zeros(size, bool)
        for closed in (True, False):
            own = [(i, s[:-1] if closed else s) for i, s in spelt if (s[-1] == _END) == closed]
            flat = np.array([b for _, s in own for b in s], np.int64)
            length = np.array([len(s) for _, s in own], np.int64)
            start = np.cumsum(length) - length
            symbols = self.base[flat]
            if closed:
                symbols[start + length - 1] = self.base_end[flat[start + length - 1]]
            tokens, n = self.merge(symbols, length)
            at = np.cumsum(n) - n
            ids = np.array([i for i, _ in own], np.int64)
            self.steady[ids] = (n == 1) & (tokens[at] == ids)
        self.speculated = self.failed = 0

    # --- pieces of a text ------------------------------------------------------------
    def chunks(self, text: str) -> list:
        """Pieces of a text that are encoded independently: runs without white space.

        Where a text holds special tokens or the four separators that only Python counts as
        white space, the pieces are ``(kind, string)`` pairs instead.
        """
        if not _RARE.search(text) and not any(s in text for s in self.specials):
            return text.split()
        parts = self.split_special.split(text) if self.split_special else [text]
        return [x for i, part in enumerate(parts) for x in ([("special", part)] if i % 2 else [("spelled", p) for p in self._library_words(part)])]

    def _library_words(self, text: str) -> list[str]:
        return [p for p, _ in self.pre_tokenizer.pre_tokenize_str(self.normalizer.normalize_str(text))]

    def _words(self, chunks: list) -> tuple[list[str], np.ndarray]:
        """All words of all chunks as strings of one character per byte, and the words per chunk.

        Chunks below U+0250 are lowered and split by one pattern over all of them, as
        composition changes nothing there and case maps character by character; the
        library splits the others.
        """
        if not chunks:
            return [], np.empty(0, np.int64)
        plain = [c if isinstance(c, str) else "" for c in chunks]
        lowered = "\n".join(plain).lower()
        if _LATIN_ONLY.search(lowered):
            other = {i for i, c in enumerate(plain) if _LATIN_ONLY.search(c) or _LATIN_ONLY.search(c.lower())}
            lowered = "\n".join(["" if i in other else c for i, c in enumerate(plain)]).lower()
        else:
            other = set()
        found = _LATIN_WORDS.findall(lowered + "\n")
        spelled = "\0".join(found).encode().decode("latin-1").split("\0") if "\0" not in lowered else [w.encode().decode("latin-1") for w in found]
        words, counts = [], np.zeros(len(chunks), np.int64)
        stops = [k for k, w in enumerate(found) if w == "\n"]
        if not other and len(plain) == len(chunks) and all(isinstance(c, str) for c in chunks):
            marks = np.array(stops, np.int64)
            counts = np.diff(np.concatenate([[-1], marks])) - 1
            return [w for w in spelled if w != "\n"], counts
        at = 0
        for i, stop in enumerate(stops):
            own = spelled[at:stop]
            at = stop + 1
            c = chunks[i]
            if isinstance(c, tuple):
                own = [self._bytes_of(c[1])] if c[0] == "spelled" else []
            elif i in other:
                own = [self._bytes_of(p) for p in self._library_words(c)]
            words += own
            counts[i] = len(own)
        return words, counts

    def _bytes_of(self, spelled: str) -> str:
        return spelled.translate(self.to_byte)

    # --- speculation, verification, merging ---------------------------------------------
    def propose(self, symbols: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Greedy longest matches of all words at once: tokens word by word, and tokens per word.

        Each round moves every unfinished word one symbol down the trie; a word that can't
        move takes the longest token it passed and begins again behind it.
        """
        out_word, out_token, out_order = [], [], []
        word = np.arange(len(start))
        pos, node, begun = start.copy(), np.zeros(len(start), np.int64), start.copy()
        best, best_end = np.full(len(start), -1, np.int64), start.copy()
        stop = start + length
        while len(word):
            at_end = pos == stop
            symbol = np.where(at_end, _END, symbols[np.minimum(pos, len(symbols) - 1)])
            over = pos > stop
            to = np.where(over, -1, self.edges.get(node << 9 | symbol, -1))
            token = self.token_at[np.maximum(to, 0)]
            # A token without the word ending can't cover the last symbol.
            fits = (to >= 0) & (token >= 0) & (at_end | (pos + 1 < stop))
            best, best_end = np.where(fits, token, best), np.where(fits, pos + 1, best_end)
            stuck = to < 0
            pos, node = np.where(stuck, best_end, pos + 1), np.where(stuck, 0, to)
            if stuck.any():
                took = np.flatnonzero(stuck)
                out_word.append(word[took])
                out_token.append(best[took])
                out_order.append(begun[took])
                begun = np.where(stuck, best_end, begun)
                done = stuck & ((best_end > stop) | (best < 0))
                best = np.where(stuck, -1, best)
                if done.any():
                    live = ~done
                    word, pos, node, begun, best, best_end, stop = word[live], pos[live], node[live], begun[live], best[live], best_end[live], stop[live]
        if not out_word:
            return np.empty(0, np.int64), np.zeros(len(start), np.int64)
        w, t, o = np.concatenate(out_word), np.concatenate(out_token), np.concatenate(out_order)
        order = np.lexsort((o, w))
        return t[order], np.bincount(w, minlength=len(start))

    def fits(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Whether each pair of tokens, put together, encodes to that pair.

        The merges at the boundary are replayed backwards, for all pairs at once: a pair
        fails if a merge across the boundary would have come before the merge that is being
        undone. The later of the two boundary tokens is undone first; at equal rank the
        left one was made first.
        """
        ok = np.ones(len(left), bool)
        at, limit = np.arange(len(left)), np.full(len(left), _NEVER)
        while len(at):
            crossed = self.ranks.get(left << 20 | right, _NEVER) < limit
            ok[at[crossed]] = False
            born_l, born_r = self.birth[left], self.birth[right]
            go = ~crossed & ((born_l >= 0) | (born_r >= 0))
            at, left, right, born_l, born_r = at[go], left[go], right[go], born_l[go], born_r[go]
            undo_left = born_l > born_r
            limit = np.where(undo_left, born_l, born_r + 1)
            left, right = np.where(undo_left, self.right[left], left), np.where(undo_left, right, self.left[right])
        return ok

    def merge(self, tokens: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Exact merging of many words: each round makes every word's pairs of least rank, from the left."""
        tokens, word = tokens.copy(), np.repeat(np.arange(len(length)), length)
        n = length.copy()
        kept_word, kept_token, kept_order = [], [], []
        order = np.arange(len(tokens))
        while len(tokens):
            inside = word[1:] == word[:-1]
            rank = np.full(len(tokens), _NEVER)
            pair = np.flatnonzero(inside)
            rank[pair] = self.ranks.get(tokens[pair] << 20 | tokens[pair + 1], _NEVER)
            begin = np.flatnonzero(np.concatenate([[True], ~inside]))
            least = np.repeat(np.minimum.reduceat(rank, begin), np.diff(np.append(begin, len(tokens))))
            over = least == _NEVER
            kept_word.append(word[over])
            kept_token.append(tokens[over])
            kept_order.append(order[over])
            hits = np.flatnonzero((rank == least) & ~over)
            # Of hits that share a token (a run of equal symbols) every second one merges.
            run = np.concatenate([[True], np.diff(hits) > 1]) if len(hits) else np.empty(0, bool)
            place = np.arange(len(hits)) - np.repeat(np.flatnonzero(run), np.diff(np.append(np.flatnonzero(run), len(hits)))) if len(hits) else hits
            hits = hits[place % 2 == 0]
            tokens[hits] = self.made[rank[hits]]
            live = ~over
            live[hits + 1] = False
            np.subtract.at(n, word[hits], 1)
            tokens, word, order = tokens[live], word[live], order[live]
        if not kept_word:
            return tokens, n
        w, t, o = np.concatenate(kept_word), np.concatenate(kept_token), np.concatenate(kept_order)
        return t[np.argsort(o, kind="stable")], n

    def _propose_long(self, word: bytes) -> list[int]:
        """Greedy longest match of one word; empty if some part has no token."""
        symbols, out, i = [*word, _END], [], 0
        while i < len(symbols):
            node, best, j = 0, -1, i
            end = i
            while j < len(symbols) and (node := self.edge_of.get(node << 9 | symbols[j], -1)) > 0:
                j += 1
                if self.token_at[node] >= 0 and j != len(word):
                    best, end = int(self.token_at[node]), j
            if best < 0:
                return []
            out.append(best)
            i = end
        return out

    def _merge_long(self, word: bytes) -> list[int]:
        """Exact merging of one word with a heap over a linked list."""
        tokens = self.base[list(word)].tolist()
        tokens[-1] = int(self.base_end[word[-1]])
        n, made = len(tokens), self.made.tolist()
        after, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap = [(r, i, k) for i in range(n - 1) if (r := self.rank_of.get(k := tokens[i] << 20 | tokens[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            r, i, k = heapq.heappop(heap)
            j = after[i] if alive[i] else n
            if j >= n or tokens[i] << 20 | tokens[j] != k:
                continue
            tokens[i], alive[j], after[i] = made[r], False, after[j]
            if after[j] < n:
                before[after[j]] = i
            for x, y in ((before[i], i), (i, after[i])):
                if x >= 0 and y < n and (q := self.rank_of.get(p := tokens[x] << 20 | tokens[y])) is not None:
                    heapq.heappush(heap, (q, x, p))
        return [t for t, ok in zip(tokens, alive, strict=True) if ok]

    def _encode_long(self, word: bytes) -> list[int]:
        out = np.array(self._propose_long(word), np.int64)
        if len(out) and self.steady[out].all() and self.fits(out[:-1], out[1:]).all():
            return out.tolist()
        return self._merge_long(word)

    def encode_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Tokens of all words in a row, and tokens per word; a word has one character per byte."""
        length = np.array([len(w) for w in words], np.int64)
        far = np.flatnonzero(length > LONG_WORD).tolist()
        if far:
            near = np.flatnonzero(length <= LONG_WORD)
            tokens, m = self.encode_words([words[i] for i in near.tolist()]) if len(near) else (np.empty(0, np.int64), np.empty(0, np.int64))
            own = [self._encode_long(words[i].encode("latin-1")) for i in far]
            n = np.zeros(len(words), np.int64)
            n[near], n[far] = m, [len(x) for x in own]
            owner = np.concatenate([np.repeat(near, m), np.repeat(far, [len(x) for x in own])])
            return np.concatenate([tokens, np.array([t for x in own for t in x], np.int64)])[np.argsort(owner, kind="stable")], n
        symbols = np.frombuffer("".join(words).encode("latin-1"), np.uint8).astype(np.int64)
        start = np.cumsum(length) - length
        tokens, n = self.propose(symbols, start, length)
        owner = np.repeat(np.arange(len(words)), n)
        good = n > 0
        bad = tokens < 0
        good[owner[bad | ~self.steady[np.maximum(tokens, 0)]]] = False
        inner = np.flatnonzero((owner[1:] == owner[:-1]) & good[owner[1:]])
        good[owner[inner[~self.fits(tokens[inner], tokens[inner + 1])]]] = False
        self.speculated += len(words)
        wrong = np.flatnonzero(~good)
        self.failed += len(wrong)
        if not len(wrong):
            return tokens, n
        # Words that failed are merged from their bytes and put back in their places.
        lw = length[wrong]
        flat = np.repeat(start[wrong] - (np.cumsum(lw) - lw), lw) + np.arange(lw.sum())
        base = self.base[symbols[flat]]
        last = np.cumsum(lw) - 1
        base[last] = self.base_end[symbols[flat[last]]]
        merged, m = self.merge(base, lw)
        right = good[owner]
        all_word = np.concatenate([owner[right], np.repeat(wrong, m)])
        all_token = np.concatenate([tokens[right], merged])
        n[wrong] = m
        return all_token[np.argsort(all_word, kind="stable")], n

    def encode_chunks(self, chunks: list, encode: Callable | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Tokens of all chunks in a row, and tokens per chunk; ``encode`` may stand for ``encode_words``."""
        words, per_chunk = self._words(chunks)
        tokens, n = (encode or self.encode_words)(words) if words else (np.empty(0, np.int64), np.empty(0, np.int64))
        word_end = np.concatenate([[0], np.cumsum(n)])
        size = np.diff(word_end[np.concatenate([[0], np.cumsum(per_chunk)])])
        special = [i for i, c in enumerate(chunks) if isinstance(c, tuple) and c[0] == "special"]
        if special:
            at = np.cumsum(size)[special] - size[special]
            tokens = np.insert(tokens, at, [self.specials[chunks[i][1]] for i in special])
            size[special] = 1
        return tokens, size

    def encode(self, text: str | None) -> list[int]:
        return self.encode_chunks(self.chunks(text or ""))[0].tolist()

    def decode(self, ids) -> str:
        """Token names joined by one blank, as a file without a decoder has it; special tokens are kept."""
        return " ".join([self.names[int(i)] for i in ids])


_LOADED: dict[str, WordBpe] = {}
_TABLES: dict[tuple[str, str], ChunkTable] = {}


def loaded(path: str) -> WordBpe:
    """One tokenizer per worker process and file."""
    if path not in _LOADED:
        _LOADED[path] = WordBpe(path)
    return _LOADED[path]


class ChunkTable:
    """What a caller wants of each distinct chunk, made in batches.

    Two generations bound the memory: when the young one is full it becomes the old one,
    and a chunk that turns up again moves back, so frequent chunks are never made anew.
    """

    def __init__(self, bpe: WordBpe, kind: str):
        self.bpe, self.kind = bpe, kind
        self.young: dict = {}
        self.old: dict = {}

    def _made(self, chunks: list) -> Iterator:
        tokens, size = self.bpe.encode_chunks(chunks)
        ends = np.cumsum(size)
        if self.kind == "bytes":
            raw = tokens.astype("<u4").tobytes()
            return (raw[a:b] for a, b in zip((4 * (ends - size)).tolist(), (4 * ends).tolist(), strict=True))
        listed, names = tokens.tolist(), self.bpe.names
        spans = zip((ends - size).tolist(), ends.tolist(), strict=True)
        if self.kind == "tuple":
            return (tuple(listed[a:b]) for a, b in spans)
        numbers, named = [str(i) for i in listed], [names[i] for i in listed]
        return ((" ".join(numbers[a:b]), " ".join(named[a:b])) for a, b in spans)

    def forget(self) -> None:
        """Called when a task ends, so that an idle worker holds no memory for it."""
        self.young, self.old = {}, {}

    def learn(self, documents: list[list]):
        """The lookup function for all chunks of these documents."""
        need = set().union(*documents)
        if len(self.young) > CACHED_CHUNKS:
            self.young, self.old = {}, self.young
        missing = need - self.young.keys()
        again = missing & self.old.keys()
        self.young.update({c: self.old[c] for c in again})
        new = list(missing - again)
        if new:
            self.young.update(zip(new, self._made(new), strict=True))
        return self.young.__getitem__


class Runs:
    """Runs of ids by key in one array, made in batches while they are remembered.

    Memory is bounded: a table that would hold more than ``limit`` keys goes on with those
    of the last batch.
    """

    def __init__(self, make: Callable[[list], tuple[np.ndarray, np.ndarray]], limit: int):
        self.make, self.limit = make, limit
        self.forget()

    def forget(self) -> None:
        """Called when a task ends, so that an idle worker holds no memory for it."""
        self.place: dict = {}
        self.tokens, self.size = np.empty(0, np.int32), np.empty(0, np.int64)

    def places(self, keys: list) -> np.ndarray:
        """Where the table has each of these distinct keys, which it learns if need be."""
        at = np.fromiter(map(self.place.get, keys, itertools.repeat(-1)), np.int64, len(keys))
        new = np.flatnonzero(at < 0)
        if len(new) and len(self.place) + len(new) > self.limit:
            held = np.flatnonzero(at >= 0)
            self.tokens, self.size = self.taken(at[held]), self.size[at[held]]
            self.place = dict(zip((keys[i] for i in held.tolist()), range(len(held)), strict=True))
            at[held] = np.arange(len(held))
        if len(new):
            mine = [keys[i] for i in new.tolist()]
            tokens, size = self.make(mine)
            at[new] = np.arange(len(self.size), len(self.size) + len(new))
            self.place.update(zip(mine, at[new].tolist(), strict=True))
            self.tokens, self.size = np.concatenate([self.tokens, tokens.astype(np.int32)]), np.concatenate([self.size, size])
        return at

    def taken(self, at: np.ndarray) -> np.ndarray:
        """The runs at these places, one behind the other."""
        n = self.size[at]
        start = (np.cumsum(self.size) - self.size)[at]
        return self.tokens[np.repeat(start - (np.cumsum(n) - n), n) + np.arange(n.sum())]


class IdTable:
    """The ids of whole texts as arrays; distinct chunks, and distinct words of new chunks, are encoded once while they are remembered.

    Texts are split and their chunks numbered column by column, so work per occurrence of a
    chunk is one look-up in an array.
    """

    def __init__(self, bpe: WordBpe):
        self.bpe = bpe
        self.words = Runs(bpe.encode_words, CACHED_CHUNKS)
        self.chunks = Runs(lambda chunks: bpe.encode_chunks(chunks, self._encoded), 3 * CACHED_CHUNKS)

    def forget(self) -> None:
        self.words.forget()
        self.chunks.forget()

    def _encoded(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        number = {w: i for i, w in enumerate(dict.fromkeys(words))}
        at = self.words.places(list(number))[np.fromiter(map(number.__getitem__, words), np.int64, len(words))]
        return self.words.taken(at), self.words.size[at]

    def ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and ids per text; null is empty."""
        texts = pc.fill_null(texts.cast(pa.string()), "")
        odd = pc.match_substring_regex(texts, self.bpe.odd)
        if pc.any(odd).as_py():
            # Such texts are cut by the library's rules, one by one.
            own = [self.bpe.chunks(t) if o else None for t, o in zip(texts.to_pylist(), odd.to_pylist(), strict=True)]
            texts = pc.if_else(odd, "", texts)
        else:
            own = []
        split = pc.utf8_split_whitespace(texts)
        named = split.flatten().dictionary_encode()
        chunks, at, per_text = named.dictionary.to_pylist(), named.indices.to_numpy(zero_copy_only=False), pc.list_value_length(split).to_numpy(zero_copy_only=False).astype(np.int64)
        if any(own):
            more = list({c for cs in own if cs for c in cs} - set(chunks))
            number = {c: i for i, c in enumerate(chunks + more)}
            starts = np.cumsum(per_text) - per_text
            parts = [np.array([number[c] for c in cs], np.int64) if cs else at[a : a + n] for cs, a, n in zip(own, starts.tolist(), per_text.tolist(), strict=True)]
            chunks, at, per_text = chunks + more, np.concatenate(parts), np.array([len(x) for x in parts], np.int64)
        occurs = self.chunks.places(chunks)[at]
        ends = np.concatenate([[0], np.cumsum(self.chunks.size[occurs])])
        return self.chunks.taken(occurs), np.diff(ends[np.concatenate([[0], np.cumsum(per_text)])])


_IDS: dict[str, IdTable] = {}


def ids_of(path: str) -> IdTable:
    """One table of ids per worker process and file."""
    if path not in _IDS:
        _IDS[path] = IdTable(loaded(path))
    return _IDS[path]


def table_of(path: str, kind: str) -> ChunkTable:
    """One table per worker process, file and use: ids and names as text, bytes, or a tuple of ids."""
    if (path, kind) not in _TABLES:
        _TABLES[path, kind] = ChunkTable(loaded(path), kind)
    return _TABLES[path, kind]


_REPORT = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def report(docs: DataFrame, path: str) -> DataFrame:
    """Count and digests of the ids and of the decoded text of every whole text; null and empty give no tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, table = loaded(path), table_of(path, "text")
        for batch in batches:
            for part in slices(batch, "text", 2_000_000):
                documents = [bpe.chunks(t or "") for t in part.column("text").to_pylist()]
                made = table.learn(documents)
                n, ids_sha, dec_sha = [], [], []
                for chunks in documents:
                    both = list(map(made, chunks))
                    ids = " ".join([x[0] for x in both])
                    n.append(ids.count(" ") + 1 if ids else 0)
                    ids_sha.append(hashlib.sha256(ids.encode()).hexdigest())
                    dec_sha.append(hashlib.sha256(" ".join([x[1] for x in both]).encode()).hexdigest())
                yield batch_of({"doc_id": part.column("doc_id"), "n_tokens": n, "ids_sha256": ids_sha, "decoded_sha256": dec_sha}, _REPORT)
        table.forget()
        give_back()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode(docs: DataFrame, path: str, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, ids``: the token ids of every whole text as an array."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        table = table_of(path, "tuple")
        for batch in batches:
            for part in slices(batch, "text", 2_000_000):
                documents = [bpe.chunks(t or "") for t in part.column("text").to_pylist()]
                made = table.learn(documents)
                ids = [[t for c in chunks for t in made(c)] for chunks in documents]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])
        table.forget()
        give_back()

    return docs.selectExpr(f"`{id_col}` AS doc_id", f"`{text}` AS text").mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """``doc_id, text`` from ``doc_id, ids``; the names are those of the vocabulary, joined by blanks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for b in batches:
            texts = [bpe.decode(ids or ()) for ids in b.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")
