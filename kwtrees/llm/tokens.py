"""Exact token ids of whole texts by a public tokenizer file, fast enough for a
corpus. Neither tokenizer used here merges across a space, so a text's ids are
those of its space-separated pieces. The pieces of many texts are cut and hashed at
once on their bytes; the ids of each are remembered by its hash, with its length
and first bytes as a check, and new pieces go in one call to a byte-pair merger
built from the same file's vocabulary. What that shortcut does not cover (white
space beside a space, control characters, letters whose lower case depends on
their neighbours, texts that hold an added token) is encoded by the tokenizers
library itself, and the tests hold both ways against each other."""

from __future__ import annotations

import json
import os
import unicodedata

import numpy as np

from . import common

#: Pieces a worker remembers for good, the first it meets (the frequent ones are
#: soon among them); later ones are forgotten after the batch at hand.
REMEMBER = 350_000
_U = np.uint64
#: First piece of a text, which has no space before it.
_FIRST = _U(0xC6BC279692B5CC83)
_LOADED: dict[tuple[str, str], "Encoder"] = {}
common.FORGET.append(_LOADED.clear)


def tokenizer_path(name: str) -> str:
    from kwtrees import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def encoder(path: str, spaces: str) -> "Encoder":
    """This process's encoder for a tokenizer file; ``spaces`` says what a space
    is to it: "part" of the next piece, or "gap" that leaves no id."""
    if (path, spaces) not in _LOADED:
        _LOADED[path, spaces] = Encoder(path, spaces)
    return _LOADED[path, spaces]


def _byte_letters() -> dict[str, int]:
    """The letter that byte-level vocabularies write for each byte: itself where
    it prints, else the next free letter from U+0100 on."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(0x100 + i): b for i, b in enumerate(hidden)}


class Encoder:
    def __init__(self, path: str, spaces: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import regex
        import tiktoken
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.size = self.tokenizer.get_vocab_size()
        assert self.size <= 1 << 16, "ids are kept in 16 bits"
        self.gap = spaces == "gap"
        self.known = Pieces()
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        special = {t["content"] for t in spec["added_tokens"]}
        self.added = sorted({(c.lower() if self.gap else c).encode() for c in special})
        letters, end = _byte_letters(), spec["model"].get("end_of_word_suffix") or ""
        ranks = {}
        for token, rank in spec["model"]["vocab"].items():
            if token not in special:
                last = bool(end) and token.endswith(end)
                ranks[bytes(letters[c] for c in (token[: -len(end)] if last else token)) + b"\0" * last] = rank
        cut = spec["pre_tokenizer"].get("pretokenizers", [{}])[0].get("pattern", {}).get("Regex", "")
        if self.gap:  # pieces are lower-cased, split, and each part ends with the mark
            self.parts = regex.compile(f"{cut}|\n")
            pattern, mark = "[^\\x00]*\\x00", b"\1\0"
        else:
            pattern, mark = r"\x00|'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}\x00]+|\s+(?!\S)|\s+", b"\0"
        self.merger = tiktoken.Encoding("pieces", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.mark = ranks[mark]
        del spec
        common._give_back()

    def _raw(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, np.uint16).tobytes() for e in self.tokenizer.encode_batch(texts, add_special_tokens=False)]

    def _plain(self, piece: str) -> bool:
        if not self.gap:
            return "\0" not in piece
        return "\0" not in piece and "\1" not in piece and "Σ" not in piece and "İ" not in piece

    def _merge(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pieces by the merger, one after the other, and how many each has;
        all in one string with marks between."""
        if not pieces:
            return np.zeros(0, np.uint16), np.zeros(0, np.int32)
        if self.gap:  # no piece holds a line end
            low = unicodedata.normalize("NFC", "\n".join(pieces)).lower() + "\n"
            text = ("\0".join(self.parts.findall(low)) + "\0").replace("\n\0", "\1\0")
        else:
            text = "\0".join(pieces) + "\0"
        ids = np.array(self.merger.encode_ordinary(text), np.uint16)
        last = ids == self.mark
        return ids[~last], (np.diff(np.flatnonzero(last), prepend=-1) - 1).astype(np.int32)

    def _learn(self, pieces: list[bytes], first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of new pieces, one after the other, and how many each has; -1 for
        one whose whole text the library must encode. ``first``: which have no
        space before them."""
        texts = b" ".join(pieces).decode("utf-8").split(" ")
        if self.gap:
            if self._plain("".join(texts)):
                return self._merge(texts)
            plain = np.fromiter(map(self._plain, texts), bool, len(texts))
        else:
            plain = np.fromiter((p == p.strip() and "\0" not in p for p in texts), bool, len(texts))
        given = [t if self.gap or f else " " + t for t, ok, f in zip(texts, plain.tolist(), first.tolist()) if ok]
        ids, count = self._merge(given)
        sizes = np.full(len(texts), -1, np.int32)
        sizes[plain] = count
        if self.gap:  # the library's ids of single pieces go in between
            odd = np.flatnonzero(~plain)
            got = dict(zip(odd.tolist(), self._raw([texts[i] for i in odd.tolist()])))
            sizes[odd] = [len(x) // 2 for x in got.values()]
            own = iter(np.split(ids, np.cumsum(count)[:-1]))
            ids = np.concatenate([np.frombuffer(got[i], np.uint16) if i in got else next(own) for i in range(len(texts))])
        return ids, sizes

    def encode(self, texts: list[str] | list[bytes]) -> list[bytes]:
        """Little-endian unsigned 16-bit ids of each text."""
        given = [t.encode() if isinstance(t, str) else t for t in texts]
        sizes = np.fromiter(map(len, given), np.int64, len(given))
        begin = np.concatenate(([0], np.cumsum(sizes + 1)))
        raw = b" ".join(given) + b" "
        data = np.frombuffer(raw, np.uint8)
        if self.gap:
            data = common.LOWER[data]
            raw = data.tobytes()
            space = (data == 32) | (data == 10)
        else:
            space = data == 32
        whole = np.zeros(len(given), bool)  # the library's texts
        for mark in self.added:
            at = raw.find(mark)
            while at >= 0:
                whole[np.searchsorted(begin, at, side="right") - 1] = True
                at = raw.find(mark, at + 1)
        if not self.gap:  # a space beside a space, or at either end of a text
            twice = np.flatnonzero(space[1:] & space[:-1])
            near = np.searchsorted(begin, np.concatenate((twice, twice + 1)), side="right") - 1
            of = near[np.isin(np.concatenate((twice, twice + 1)), begin[1:] - 1, invert=True)]
            whole[of] = True
            whole |= (sizes > 0) & (data[np.minimum(begin[:-1], len(data) - 1)] == 32)
        edge = np.flatnonzero(np.diff(np.concatenate(([True], space)).astype(np.int8)))
        start, end = edge[0::2], edge[1::2]
        doc = np.searchsorted(begin, start, side="right") - 1
        if whole.any():
            keep = ~whole[doc]
            start, end, doc = start[keep], end[keep], doc[keep]
        key = common.range_hashes(data, start, end)
        if not self.gap:
            key[start == begin[doc]] ^= _FIRST
        ids, count = self.known.find(key, data, start, end, lambda at: self._learn([raw[a:b] for a, b in zip(start[at].tolist(), end[at].tolist())], start[at] == begin[doc[at]]))
        per = np.bincount(doc, weights=np.maximum(count, 0), minlength=len(given)).astype(np.int64)
        if (count < 0).any():
            whole[doc[count < 0]] = True
        stop = 2 * np.cumsum(per)
        flat = ids.tobytes()
        out = [flat[b - 2 * n : b] for b, n in zip(stop.tolist(), per.tolist())]
        if whole.any():
            own = np.flatnonzero(whole).tolist()
            for i, x in zip(own, self._raw([given[i].decode("utf-8") for i in own])):
                out[i] = x
        return out


class Pieces:
    """Ids of remembered pieces by hash, in sorted arrays."""

    def __init__(self) -> None:
        self.keys = np.zeros(0, _U)
        self.check = np.zeros(0, _U)
        self.start = np.zeros(0, np.int64)
        self.size = np.zeros(0, np.int32)
        self.ids = np.zeros(0, np.uint16)

    def find(self, key: np.ndarray, data: np.ndarray, start: np.ndarray, end: np.ndarray, learn) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all pieces, one after the other, and the number of each.
        ``learn`` gives the ids of pieces that are not known, by their places."""
        keys, at, back = np.unique(key, return_index=True, return_inverse=True)
        check = _beginnings(data, start[at], end[at])
        begin, size = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int32)
        hit = np.zeros(len(keys), bool)
        if len(self.keys):
            near = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
            hit = (self.keys[near] == keys) & (self.check[near] == check)
            begin[hit], size[hit] = self.start[near[hit]], self.size[near[hit]]
        new, pool = np.flatnonzero(~hit), self.ids
        if len(new):
            more, sizes = learn(at[new])
            some = np.maximum(sizes, 0)
            begin[new], size[new] = len(pool) + np.cumsum(some) - some, sizes
            pool = np.concatenate((pool, more))
            if len(self.keys) < REMEMBER:
                fresh = new if not len(self.keys) else new[self.keys[np.minimum(np.searchsorted(self.keys, keys[new]), len(self.keys) - 1)] != keys[new]]
                order = np.argsort(np.concatenate((self.keys, keys[fresh])), kind="stable")
                for name, own in (("keys", keys), ("check", check), ("start", begin), ("size", size)):
                    setattr(self, name, np.concatenate((getattr(self, name), own[fresh]))[order])
                self.ids = pool
        count = size[back]
        some = np.maximum(count, 0).astype(np.int64)
        to = np.cumsum(some)
        return pool[np.repeat(begin[back] - to + some, some) + np.arange(int(to[-1]) if len(to) else 0)], count


def _beginnings(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Length and first seven bytes of pieces, in one number."""
    out = np.minimum(end - start, 255).astype(_U)
    for i in range(7):
        at = start + i
        out = out << _U(8) | np.where(at < end, data[np.minimum(at, len(data) - 1)], 0).astype(_U)
    return out
