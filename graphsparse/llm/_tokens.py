"""Token ids of whole Arrow string columns by a public tokenizer file, with words that recur encoded once.

Byte-level pair encoding looks at each pre-token alone, so the ids of a text are those of its pieces in order, for any
cut at which a pre-token begins. A single space between two non-space characters is such a cut. Each distinct piece of
a slice is looked up once in a bounded cache, or else encoded by the tokenizers library; the ids of the texts are then
gathered in NumPy. Texts with other white space are cut by the full pre-token pattern, and texts that hold the string
of a special token are encoded whole.
"""

from __future__ import annotations

import json
import os
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

END_ID = 2
#: Pieces that a worker's cache holds at most; a full cache is begun anew.
CACHE = 300_000
_SPACE = r"[\s\x0b\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
_UNSAFE = f" {_SPACE}|{_SPACE} | $|^ "


#: Letters that every Unicode version agrees on, up to a character that is none in any.
_RUN = r"[A-Za-z\x{c0}-\x{d6}\x{d8}-\x{f6}\x{f8}-\x{24f}]+"
_LETTERS = rf"^(?P<a> ?{_RUN})(?P<b>[\x00-\x40\x5b-\x60\x7b-\x7f](?s:.*))$"

_LEAD = " a"


#: Pieces that the tokenizer encodes in one call; what it returns for a token is many times its id.
BATCH = 4096


class _Cache:
    """Known pieces, and the ids of all of them one after another; ``learn`` gives the ids of new ones, one after
    another, and where each one's end. It holds ``most`` pieces."""

    def __init__(self, learn: Callable[[pa.Array], tuple[np.ndarray, np.ndarray]], most: int) -> None:
        self.learn, self.most = learn, most
        self.clear()

    def clear(self) -> None:
        self.known = pa.array([], pa.large_string())
        self.ids, self.used = np.zeros(1 << 16, np.uint32), 0
        self.at = np.zeros(1 << 16, np.int64)  # where each known piece's ids begin; the next one's begin is their end

    def add(self, new: pa.Array, ids: np.ndarray, ends: np.ndarray) -> None:
        n = len(self.known)
        if self.used + len(ids) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(max(len(self.ids), len(ids)), np.uint32)])
        if n + len(new) + 1 > len(self.at):
            self.at = np.concatenate([self.at, np.zeros(max(len(self.at), len(new) + 1), np.int64)])
        self.ids[self.used : self.used + len(ids)] = ids
        self.at[n + 1 : n + 1 + len(new)] = self.used + ends
        self.used += len(ids)
        self.known = pa.concat_arrays([self.known, new])

    def lookup(self, pieces: pa.Array) -> np.ndarray:
        """The number of each of distinct pieces, after learning those that are new. Where that would be too many to
        hold, only those that are known and asked for now stay."""
        found = pc.index_in(pieces, value_set=self.known)
        if found.null_count == 0:
            return found.to_numpy(zero_copy_only=False).astype(np.int64)
        miss = found.is_null()
        code = pieces.filter(miss).dictionary_encode()
        if len(self.known) and len(self.known) + len(code.dictionary) > self.most:
            old = found.drop_null().to_numpy(zero_copy_only=False)
            ids, ends = _pick(self.ids, self.at[old], self.at[old + 1] - self.at[old])
            self.clear()
            self.add(pieces.filter(pc.invert(miss)), ids, ends)
            found = pc.index_in(pieces, value_set=self.known)
        base = len(self.known)
        self.add(code.dictionary, *self.learn(code.dictionary))
        out = found.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        out[miss.to_numpy(zero_copy_only=False)] = base + code.indices.to_numpy(zero_copy_only=False)
        return out


def _pick(pool: np.ndarray, lo: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stretches of the pool one after another, and where each one ends."""
    ends = np.cumsum(size)
    return pool[np.repeat(lo - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)], ends


class Encoder:
    """``encode(column)`` gives the ids of each text, without an end id."""

    def __init__(self, path: str | None = None, most: int | None = None):
        from graphsparse import _tokenizer_assets
        import regex

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        path = path or _tokenizer_assets.path("byte_bpe_50k.json")
        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            self.added = [x["content"] for x in json.load(f).get("added_tokens", [])]
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)
        #: bytes of each id: a byte-level vocabulary writes every byte as one character
        self.width = np.zeros(self.tokenizer.get_vocab_size(), np.int64)
        for token, i in self.tokenizer.get_vocab().items():
            self.width[i] = len(token)
        self.cache, self.heads, self.tails = (_Cache(f, most or CACHE) for f in (self._learn, self._learn_heads, self._learn_tails))

    def _encode(self, texts: list[str]) -> np.ndarray:
        found = self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)
        return np.concatenate([np.zeros(0, np.uint32), *(np.asarray(e.ids, np.uint32) for e in found)])

    def _joined(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the pieces, one after another, and where each one's end. Pieces that may follow one another without
        a pre-token that spans both are encoded as one text, as a call for each costs more than its ids."""
        text: list[list[str]] = []
        open_end = False
        for p in pieces:
            joins = open_end and len(p) > 1 and p[0] == " " and not p[1].isspace()
            if joins:
                text[-1].append(p)
            else:
                text.append([p])
            open_end = bool(p) and not p[-1].isspace()
        flat = self._encode(["".join(t) for t in text])
        at = np.cumsum([len(p.encode()) for p in pieces])
        return flat, np.searchsorted(np.cumsum(self.width[flat]), at, "right")

    def _in_batches(self, pieces: pa.Array, run: Callable[[pa.Array], tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
        ids, ends, n = [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)], 0
        for k in range(0, len(pieces), BATCH):
            flat, end = run(pieces.slice(k, BATCH))
            ids.append(flat)
            ends.append(end + n)
            n += len(flat)
        return np.concatenate(ids), np.concatenate(ends)

    def _learn_heads(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Runs of letters behind a space are all one text; the others are joined where they may be."""
        spaced = pc.match_substring_regex(pieces, f"^ {_RUN}$")
        if not pc.all(spaced).as_py():
            order = pc.array_sort_indices(spaced.cast(pa.uint8()), order="descending")
            back = np.empty(len(pieces), np.int64)
            back[order.to_numpy()] = np.arange(len(pieces))
            sorted_pieces, n = pieces.take(order), pc.sum(spaced.cast(pa.int64())).as_py()
            ids, ends = self._learn_heads(sorted_pieces.slice(0, n)) if n else (np.zeros(0, np.uint32), np.zeros(0, np.int64))
            more, more_ends = self._in_batches(sorted_pieces.slice(n), lambda x: self._joined(x.to_pylist()))
            pool, ends = np.concatenate([ids, more]), np.concatenate([ends, more_ends + len(ids)])
            begins = np.concatenate([[0], ends[:-1]])
            return _pick(pool, begins[back], (ends - begins)[back])

        def run(some: pa.Array) -> tuple[np.ndarray, np.ndarray]:
            flat = self._encode(["".join(some.to_pylist())])
            at = np.cumsum(pc.binary_length(some).to_numpy(zero_copy_only=False))
            return flat, np.searchsorted(np.cumsum(self.width[flat]), at, "right")

        return self._in_batches(pieces, run)

    def _learn_tails(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """A tail is encoded behind a letter, as then most of them are one text; the letter's one id is left out."""
        flat, ends = self._in_batches(pieces, lambda x: self._joined([_LEAD + t for t in x.to_pylist()]))
        begins = np.concatenate([[0], ends[:-1]])[: len(ends)] + 1
        return _pick(flat, begins, ends - begins)

    def _learn(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """A run of Latin letters and what follows it are pre-tokens of their own, and both recur in other pieces."""
        cut = pc.extract_regex(pieces, _LETTERS)
        whole = cut.is_null()
        head = pc.if_else(whole, pieces, pc.struct_field(cut, "a")).dictionary_encode()
        tail = pc.if_else(whole, pa.scalar("", pa.large_string()), pc.struct_field(cut, "b")).dictionary_encode()
        parts = []
        for cache, code in ((self.heads, head), (self.tails, tail)):
            numbers = cache.lookup(code.dictionary)[code.indices.to_numpy(zero_copy_only=False)]
            parts.append((cache.ids[: cache.used], cache.at[numbers], cache.at[numbers + 1] - cache.at[numbers]))
        (a, lo_a, n_a), (b, lo_b, n_b) = parts
        ids, ends = _pick(np.concatenate([a, b]), np.stack([lo_a, lo_b + len(a)], 1).ravel(), np.stack([n_a, n_b], 1).ravel())
        return ids, ends[1::2]

    def _gather(self, numbers: np.ndarray, bounds: np.ndarray) -> list[np.ndarray]:
        """Ids of the texts whose pieces lie between the bounds."""
        at = self.cache.at
        lo, size = at[numbers], at[numbers + 1] - at[numbers]
        flat, ends = _pick(self.cache.ids, lo, size)
        cut = np.concatenate([[0], ends])[bounds]
        return [flat[a:b] for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]

    def encode(self, column: pa.Array) -> list[np.ndarray]:
        column = pc.fill_null(column, "").cast(pa.large_string())
        odd = pc.match_substring_regex(column, _UNSAFE).to_numpy(zero_copy_only=False)
        whole = np.zeros(len(column), bool)
        for a in self.added:
            whole |= pc.match_substring(column, a).to_numpy(zero_copy_only=False)
        odd &= ~whole
        out: list[np.ndarray] = [np.zeros(0, np.uint32)] * len(column)
        plain = np.flatnonzero(~odd & ~whole)
        if len(plain):
            parts = pc.split_pattern(column.take(pa.array(plain)), " ")
            bounds = np.asarray(parts.offsets)
            flat = pc.list_flatten(parts)
            bounds = bounds - bounds[0]
            code = flat.dictionary_encode()
            kinds = code.dictionary
            first = np.zeros(len(flat), bool)
            first[bounds[:-1]] = True
            idx = code.indices.to_numpy(zero_copy_only=False).astype(np.int64)
            # one lookup for both forms, so that numbers stay valid if the cache is begun anew
            lead = np.unique(idx[first])
            numbers = self.cache.lookup(pa.concat_arrays([pc.binary_join_element_wise(pa.scalar("", pa.large_string()), kinds, pa.scalar(" ", pa.large_string())), kinds.take(pa.array(lead))]))
            spaced, bare = numbers[: len(kinds)], np.zeros(len(kinds), np.int64)
            bare[lead] = numbers[len(kinds) :]
            for i, ids in zip(plain, self._gather(np.where(first, bare[idx], spaced[idx]), bounds), strict=True):
                out[i] = ids
        texts = np.flatnonzero(odd)
        if len(texts):
            cut = [self.pattern.findall(column[int(i)].as_py()) for i in texts]
            code = pa.array([p for c in cut for p in c], pa.large_string()).dictionary_encode()
            numbers = self.cache.lookup(code.dictionary)
            bounds = np.concatenate([[0], np.cumsum([len(c) for c in cut])]).astype(np.int64)
            for i, ids in zip(texts, self._gather(numbers[code.indices.to_numpy(zero_copy_only=False)], bounds), strict=True):
                out[i] = ids
        for i in np.flatnonzero(whole):
            out[i] = np.asarray(self.tokenizer.encode(column[int(i)].as_py(), add_special_tokens=False).ids, np.uint32)
        return out


_encoders: dict[tuple[str | None, int | None], Encoder] = {}


def encoder(path: str | None = None, most: int | None = None) -> Encoder:
    """The encoder of this Python worker for a tokenizer file, whose caches hold ``most`` pieces (None: CACHE)."""
    if (path, most) not in _encoders:
        _encoders[path, most] = Encoder(path, most)
    return _encoders[path, most]


def encoded(column: pa.Array, path: str | None = None, most: int | None = None) -> Iterator[np.ndarray]:
    """Ids of each text, with the end id, as unsigned 32-bit integers."""
    end = np.array([END_ID], np.uint32)
    for ids in encoder(path, most).encode(column):
        yield np.concatenate([ids, end])
