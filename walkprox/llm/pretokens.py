"""Exact byte-level BPE encoding that looks up whole pre-tokens.

The pre-tokens of many texts are found with numpy over code points instead of a
regular-expression engine; each distinct pre-token is encoded once per worker by
the tokenizers library and looked up afterwards: by a hash first, then its code
points are compared with those stored, three to a number, so that no other
pre-token can stand in for it. Long ones go to the library each time. Character
classes come from the library itself, asked once for each code point met, so the
split agrees with the library's Unicode tables. Texts with a special string, and
tokenizers of another kind, go to the library whole.
"""

from __future__ import annotations

import json
import re
from itertools import chain

import numpy as np

from walkprox.llm.shingles import mix

_LETTER, _NUMBER, _OTHER, _SPACE, _BREAK, _UNKNOWN = 0, 1, 2, 3, 4, 255
_BREAK_CP = 0x110000
#: Longer pre-tokens are not held in tables.
MOST_CHARS = 48
_MASKS = np.array([0, (1 << 21) - 1, (1 << 42) - 1, (1 << 63) - 1], np.uint64)
#: What may follow an apostrophe to make a pre-token of its own.
_CONTRACTIONS = ("s", "t", "re", "ve", "m", "ll", "d")


class HashTable:
    """Open addressing from nonzero 64-bit hashes to 32-bit values, probed with whole arrays."""

    def __init__(self, bits: int = 16):
        self.bits, self.size = bits, 0
        self.keys = np.zeros(1 << bits, np.uint64)
        self.values = np.zeros(1 << bits, np.int32)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """Value of each hash, or -1."""
        out = np.full(len(hashes), -1, np.int32)
        slot = (hashes >> np.uint64(64 - self.bits)).astype(np.int64)
        pending, mask = np.arange(len(hashes)), (1 << self.bits) - 1
        while pending.size:
            at = slot[pending]
            held = self.keys[at]
            hit = held == hashes[pending]
            out[pending[hit]] = self.values[at[hit]]
            on = ~hit & (held != 0)
            pending = pending[on]
            slot[pending] = (slot[pending] + 1) & mask
        return out

    def add(self, hashes: np.ndarray, values: np.ndarray) -> None:
        """Hashes must be distinct and new."""
        while (self.size + len(hashes)) * 3 > len(self.keys) * 2:
            full = self.keys != 0
            keys, vals = self.keys[full], self.values[full]
            self.bits += 1
            self.keys, self.values = np.zeros(1 << self.bits, np.uint64), np.zeros(1 << self.bits, np.int32)
            self._put(keys, vals)
        self._put(hashes, values)
        self.size += len(hashes)

    def _put(self, hashes: np.ndarray, values: np.ndarray) -> None:
        slot = (hashes >> np.uint64(64 - self.bits)).astype(np.int64)
        pending, mask = np.arange(len(hashes)), (1 << self.bits) - 1
        while pending.size:
            at = slot[pending]
            free = self.keys[at] == 0
            first = np.zeros(len(at), bool)
            first[np.unique(at, return_index=True)[1]] = True
            take = free & first
            self.keys[at[take]], self.values[at[take]] = hashes[pending[take]], values[pending[take]]
            pending, moved = pending[~take], ~free[~take]
            slot[pending[moved]] = (slot[pending[moved]] + 1) & mask


class Pretokens:
    """The pre-tokens of one chunk: where they start, how long they are, and their code points by threes, round by round."""

    def __init__(self, joined: str, points: np.ndarray, first: np.ndarray, last: np.ndarray):
        self.joined, self.first, self.last = joined, first, last
        n = last - first
        packed = points.astype(np.uint64)
        packed[:-1] |= points[1:].astype(np.uint64) << np.uint64(21)
        packed[: max(0, len(points) - 2)] |= points[2:].astype(np.uint64) << np.uint64(42)
        self.short = n <= MOST_CHARS
        self.rounds = []
        self.hashes = n.astype(np.uint64)
        own = np.flatnonzero(self.short)
        k = 0
        while own.size:
            word = packed[first[own] + k] & _MASKS[np.minimum(n[own] - k, 3)]
            self.rounds.append((own, word))
            self.hashes[own] = mix(self.hashes[own] ^ word)
            k += 3
            own = own[n[own] > k]
        self.hashes |= np.uint64(1)

    def text(self, at: np.ndarray) -> list[str]:
        return [self.joined[a:b] for a, b in zip(self.first[at].tolist(), self.last[at].tolist(), strict=True)]

    def words(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The packed code points of some short pre-tokens, one after another, and where each begins."""
        size = -(-(self.last[at] - self.first[at]) // 3)
        begins = np.cumsum(size) - size
        flat, place = np.zeros(int(size.sum()), np.uint64), np.full(len(self.first), -1, np.int64)
        place[at] = begins
        for k, (own, word) in enumerate(self.rounds):
            to = place[own]
            flat[to[to >= 0] + k] = word[to >= 0]
        return flat, begins


class WordTable:
    """Numbers of pre-tokens, found by hash and confirmed by text."""

    def __init__(self, bits: int = 16):
        self.table = HashTable(bits)
        self.flat, self.begins = np.zeros(1 << 12, np.uint64), np.zeros(1 << 10, np.int32)
        self.sizes = np.zeros(1 << 10, np.uint8)
        self.n = self.n_flat = 0

    def add(self, hashes: np.ndarray, flat: np.ndarray, begins: np.ndarray, chars: np.ndarray) -> None:
        """New pre-tokens of different hashes; they get the next numbers."""
        # a shorter text's numbers may be read past its end, never past the table's
        self.flat = _grown(self.flat, self.n_flat + len(flat) + MOST_CHARS)
        self.begins, self.sizes = (_grown(x, self.n + len(hashes)) for x in (self.begins, self.sizes))
        self.flat[self.n_flat : self.n_flat + len(flat)] = flat
        self.begins[self.n : self.n + len(hashes)] = self.n_flat + begins
        self.sizes[self.n : self.n + len(hashes)] = chars
        self.table.add(hashes, np.arange(self.n, self.n + len(hashes), dtype=np.int32))
        self.n, self.n_flat = self.n + len(hashes), self.n_flat + len(flat)

    def find(self, tokens: Pretokens) -> np.ndarray:
        """Number of each pre-token; -1 for one not held, -2 for one whose hash another text has taken, or that is too long."""
        out = self.table.find(tokens.hashes)
        out[~tokens.short] = -2
        return self.confirm(tokens, out)

    def confirm(self, tokens: Pretokens, found: np.ndarray) -> np.ndarray:
        """The numbers found, with -2 in place of those of another text."""
        other = (found >= 0) & (self.sizes[found] != tokens.last - tokens.first)
        begins = self.begins[found]
        for k, (own, word) in enumerate(tokens.rounds):
            # those not held are compared with any text's numbers, and are set right below
            other[own[self.flat[begins[own] + k] != word]] = True
        found[other & (found >= 0)] = -2
        return found


def _grown(x: np.ndarray, n: int) -> np.ndarray:
    return x if n <= len(x) else np.concatenate([x, np.zeros(max(n, 2 * len(x)) - len(x), x.dtype)])


class PretokenEncoder:
    """Encodes texts to ids; ``most_words`` bounds the worker's cache (it starts anew beyond it)."""

    def __init__(self, path: str, most_words: int = 1_000_000, chunk_chars: int = 1 << 17):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        self.whole = pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or not pre.get("use_regex", True) or spec.get("normalizer") is not None
        specials = [t["content"] for t in spec.get("added_tokens", [])]
        self.special = re.compile("|".join(map(re.escape, specials))) if specials else None
        self.vocabulary_size = self.tokenizer.get_vocab_size(with_added_tokens=True)
        # a token of a byte-level vocabulary is written with one character for each byte
        self.token_bytes = np.zeros(max(self.tokenizer.get_vocab().values(), default=0) + 1, np.int64)
        for token, number in self.tokenizer.get_vocab().items():
            self.token_bytes[number] = len(token)
        self.most_words, self.chunk_chars = most_words, chunk_chars
        self.classes = np.full(_BREAK_CP + 1, _UNKNOWN, np.uint8)
        self.classes[_BREAK_CP] = _BREAK
        self._forget()

    def _forget(self) -> None:
        self.table = WordTable()
        self.flat = np.zeros(1 << 16, np.uint32)
        self.offsets = np.zeros(1 << 12, np.int32)
        self.lengths = np.zeros(1 << 12, np.int32)
        self.n_flat = 0

    # -- splitting -------------------------------------------------------------

    def _classify(self, points: np.ndarray) -> None:
        split = self.tokenizer.pre_tokenizer.pre_tokenize_str
        for p in points.tolist():
            c = chr(p)
            self.classes[p] = next((k for k, lead in ((_LETTER, "a"), (_NUMBER, "1"), (_OTHER, "!")) if len(split(lead + c)) == 1), _SPACE)

    def split(self, texts: list[str]) -> tuple[Pretokens, np.ndarray]:
        """All pre-tokens of the texts, and the number of pre-tokens of each text."""
        joined = "\n".join(texts) + "\n"
        cp = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        ends = np.cumsum([len(t) + 1 for t in texts]) - 1
        cls = self.classes[cp]
        if (new := cls == _UNKNOWN).any():
            self._classify(np.unique(cp[new]))
            cls = self.classes[cp]
        cls[ends] = _BREAK
        n = len(cp)
        before = np.empty(n, np.uint8)
        before[0], before[1:] = _BREAK, cls[:-1]
        after = np.empty(n, np.uint8)
        after[-1], after[:-1] = _BREAK, cls[1:]
        blank = (cp == 32) & (cls == _SPACE)
        led = np.zeros(n, bool)
        led[1:] = blank[:-1]
        is_space = cls == _SPACE
        start = (cls != before) & ~(led & ~is_space)
        start |= is_space & (after != _SPACE) & (after != _BREAK)
        start[ends] = True
        for i in np.flatnonzero((cp == 39) & start & (cls == _OTHER)).tolist():
            tail = joined[i + 1 : i + 3]
            for c in _CONTRACTIONS:
                if tail.startswith(c):
                    start[i + 1] = False
                    if cls[i + 1 + len(c)] == _LETTER:
                        start[i + 1 + len(c)] = True
                    break
        at = np.flatnonzero(start)
        real = cls[at] != _BREAK
        first = at[real]
        last = np.append(at[1:], n)[real]
        counts = np.diff(np.searchsorted(first, np.concatenate([[0], ends + 1])))
        return Pretokens(joined, cp, first, last), counts

    # -- encoding --------------------------------------------------------------

    def _store(self, texts: list[str]) -> None:
        """Ids of some pre-tokens, behind those already held."""
        # one list of words in place of many texts: one result to read, and no threads that outweigh so little work
        ids = np.array(self.tokenizer.encode_batch_fast([texts], is_pretokenized=True, add_special_tokens=False)[0].ids, np.uint32)
        ends = np.cumsum(np.fromiter((len(t) if t.isascii() else len(t.encode()) for t in texts), np.int64, len(texts)))
        covered = np.cumsum(self.token_bytes[ids])
        upto = np.searchsorted(covered, ends)
        lengths = np.diff(upto, prepend=-1)
        if upto[-1] != len(ids) - 1 or (covered[upto] != ends).any():
            # a vocabulary that lacks some byte drops it
            parts = [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
            ids, lengths = np.fromiter(chain.from_iterable(parts), np.uint32), np.fromiter(map(len, parts), np.int64, len(parts))
        total, held, k = len(ids), self.held, len(texts)
        self.flat = _grown(self.flat, self.n_flat + total)
        self.offsets, self.lengths = _grown(self.offsets, held + k), _grown(self.lengths, held + k)
        self.flat[self.n_flat : self.n_flat + total] = ids
        self.offsets[held : held + k] = self.n_flat + np.cumsum(lengths) - lengths
        self.lengths[held : held + k] = lengths
        self.held, self.n_flat = held + k, self.n_flat + total

    def _words(self, tokens: Pretokens, wanted: np.ndarray | None = None) -> np.ndarray:
        """Place of each pre-token's ids in ``offsets`` and ``lengths``, good until the next call; ``wanted`` marks those asked for."""
        # places beyond the table's belong to single pre-tokens of the last call
        self.held = self.table.n
        self.n_flat = int(self.offsets[self.held - 1] + self.lengths[self.held - 1]) if self.held else 0
        found = self.table.find(tokens)
        if wanted is not None:
            found[~wanted] = 0
        if (missed := np.flatnonzero(found == -1)).size:
            fresh, where, same = np.unique(tokens.hashes[missed], return_index=True, return_inverse=True)
            if self.table.n + len(fresh) > self.most_words and self.table.n:
                self._forget()
                return self._words(tokens, wanted)
            at = missed[where]
            flat, begins = tokens.words(at)
            self.table.add(fresh, flat, begins, (tokens.last - tokens.first)[at])
            self._store(tokens.text(at))
            again = np.full(len(found), -1, np.int32)
            again[missed] = self.table.n - len(fresh) + same
            found[missed] = self.table.confirm(tokens, again)[missed]
        if (single := np.flatnonzero(found == -2)).size:
            found[single] = self.held + np.arange(len(single))
            self._store(tokens.text(single))
        return found

    def _pieces(self, texts: list[str]):
        """Texts cut where a pre-token surely ends, grouped to bounded chunks: (indices, strings) or (index, None) for the library."""
        at, parts, size = [], [], 0
        for i, text in enumerate(texts):
            if self.whole or (self.special and self.special.search(text)):
                yield [i], None
                continue
            cut = 0
            while len(text) - cut > self.chunk_chars:
                m = re.compile(r"(?<=\S) ").search(text, cut + self.chunk_chars)
                if not m:
                    break
                yield [i], [text[cut : m.start()]]
                cut = m.start()
            part = text[cut:] if cut else text
            if size + len(part) > self.chunk_chars and parts:
                yield at, parts
                at, parts, size = [], [], 0
            at.append(i)
            parts.append(part)
            size += len(part) + 1
        if parts:
            yield at, parts

    def counts(self, texts: list[str], known: tuple[WordTable, np.ndarray] | None = None) -> np.ndarray:
        """Number of ids of each text. ``known``: frequent pre-tokens and their numbers of ids."""
        out = np.zeros(len(texts), np.int64)
        for at, parts in self._pieces(texts):
            if parts is None:
                out[at[0]] = len(self.tokenizer.encode(texts[at[0]], add_special_tokens=False).ids)
                continue
            tokens, per_text = self.split(parts)
            size, missed = np.zeros(len(tokens.first), np.int64), np.ones(len(tokens.first), bool)
            if known is not None:
                frequent = known[0].find(tokens)
                missed = frequent < 0
                size[~missed] = known[1][frequent[~missed]]
            if missed.any():
                word = self._words(tokens, missed)[missed]  # first: the lengths may grow
                size[missed] = self.lengths[word]
            sums = np.concatenate([[0], np.cumsum(size)])
            to = np.cumsum(per_text)
            np.add.at(out, at, sums[to] - sums[to - per_text])
        return out

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """The ids of each text, as uint32 arrays."""
        got: list[list[np.ndarray]] = [[] for _ in texts]
        for at, parts in self._pieces(texts):
            if parts is None:
                got[at[0]].append(np.array(self.tokenizer.encode(texts[at[0]], add_special_tokens=False).ids, np.uint32))
                continue
            tokens, per_text = self.split(parts)
            word = self._words(tokens)
            size = self.lengths[word].astype(np.int64)
            ends = np.cumsum(size)
            total = int(ends[-1]) if len(ends) else 0
            ids = self.flat[np.repeat(self.offsets[word] - (ends - size), size) + np.arange(total)]
            stops = np.concatenate([[0], ends])[np.cumsum(per_text)]
            for i, a, b in zip(at, np.concatenate([[0], stops[:-1]]).tolist(), stops.tolist(), strict=True):
                got[i].append(ids[a:b])
        return [x[0] if len(x) == 1 else np.concatenate([*x, np.zeros(0, np.uint32)]) for x in got]


_made: dict[str, PretokenEncoder] = {}


def encoder(path: str) -> PretokenEncoder:
    """One encoder per worker process and vocabulary, so that its cache serves all batches and tasks."""
    if path not in _made:
        _made[path] = PretokenEncoder(path)
    return _made[path]


def vocabulary_path(name: str) -> str:
    """Place of a public vocabulary file, or the name itself where it is a path."""
    from walkprox import _tokenizer_assets

    return name if "/" in name else str(_tokenizer_assets.path(name))


def text_slices(column, most_bytes: int = 4 << 20):
    """(first row, texts) for bounded slices of an Arrow string column; null becomes the empty text."""
    at, n = 0, len(column)
    step = max(1, min(n, int(n * most_bytes / max(1, column.nbytes)))) if n else 1
    while at < n:
        yield at, [t or "" for t in column.slice(at, step).to_pylist()]
        at += step
