"""Splitting a text into the pieces that a BPE tokenizer file encodes one by one.

The pre-tokenizer of both supported families cuts a text into pieces that are encoded on
their own, so each distinct piece needs encoding only once. Texts with characters for which
the split of Python's `regex` and that of the tokenizer library might differ, or with the
string of an added token, are left whole.
"""

from __future__ import annotations

import json
import os
import re
import unicodedata
from functools import lru_cache

import numpy as np
import regex

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Fixed pattern of byte-level BPE files whose JSON only says `use_regex`.
BYTE_LEVEL_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

#: Characters on which every Unicode version and regex engine agrees; U+0130 lowers to two.
_UNSAFE = re.compile("[^\\x09\\x0a\\x0d\\x20-\\x7e\\u00a1-\\u012f\\u0131-\\u017f\\u2010-\\u2027\\u2030-\\u205e\\u20ac]")


def _on_safe(pattern: str) -> str:
    """The same pattern for safe texts only, in classes that the faster standard `re` knows."""
    def of(kind: str) -> str:
        return "".join(c for c in map(chr, range(0x2060)) if unicodedata.category(c)[0] == kind and not _UNSAFE.match(c))

    return _classes(pattern, of("L"), of("N"))


def _classes(pattern: str, letters: str, numbers: str) -> str:
    out = re.sub(r"\[(\^?)((?:\\s|\\p\{[LN]\})+)\]", lambda m: f"[{m[1]}{m[2]}]".replace(r"\p{L}", letters).replace(r"\p{N}", numbers), pattern)
    return out.replace(r"\p{L}", f"[{letters}]").replace(r"\p{N}", f"[{numbers}]")


class Splitter:
    """Pieces of a text for one tokenizer file; `known` is false for other kinds of files."""

    def __init__(self, path: str):
        self.path = path
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.spec = spec
        self.added = {a["content"]: a["id"] for a in spec.get("added_tokens", [])}
        self.added_re = re.compile("|".join(map(re.escape, sorted(self.added, key=len, reverse=True)))) if self.added else None
        pre, norm = spec.get("pre_tokenizer") or {}, spec.get("normalizer")
        steps = [p["type"] for p in pre.get("pretokenizers", [])]
        self.lower = False
        if pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and norm is None:
            pattern, self.known = BYTE_LEVEL_PATTERN, True
        elif steps == ["Split", "ByteLevel"] and norm and [n["type"] for n in norm.get("normalizers", [])] == ["NFC", "Replace", "Lowercase"]:
            pattern, self.known, self.lower = pre["pretokenizers"][0]["pattern"]["Regex"], True, True
        else:
            pattern, self.known = r"(?s).+", False
        self.pattern = regex.compile(pattern)
        self.findall = re.compile(_on_safe(pattern)).findall if self.known else self.pattern.findall

    def safe(self, text: str) -> bool:
        return self.known and not _UNSAFE.search(text) and not (self.added_re and self.added_re.search(text))

    def split(self, text: str) -> list[str]:
        """Pieces of a safe text; a text that isn't safe is one piece."""
        if not self.safe(text):
            return [text] if text else []
        return self.findall(text.lower() if self.lower else text)

    def split_any(self, text: str) -> list:
        """Pieces of any text without the library; an added token comes as its integer id."""
        if self.safe(text):
            return self.findall(text.lower() if self.lower else text)
        out: list = []
        at = 0
        for m in self.added_re.finditer(text) if self.added_re else ():
            out += self._plain(text[at : m.start()])
            out.append(self.added[m[0]])
            at = m.end()
        return out + self._plain(text[at:])

    def _plain(self, text: str) -> list[str]:
        if self.lower:
            text = regex.sub(r"\s+", " ", unicodedata.normalize("NFC", text))
            text = "".join(c.lower() for c in text)
        return self.pattern.findall(text)


class _Index(dict):
    """Numbers strings as they come; new ones also go to `pending`."""

    def __init__(self):
        self.pending: list = []

    def __missing__(self, key):
        number = self[key] = len(self)
        self.pending.append(key)
        return number


_LETTER, _NUMBER, _OTHER, _SPACE, _BLANK, _BREAK = range(1, 7)
_MULTIPLIER = np.uint64(0xD6E8FEB86659FD93)


def _random_values(n: int) -> np.ndarray:
    """Fixed odd 64-bit values, the same in every process."""
    x = (np.arange(n, dtype=np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return (x ^ (x >> np.uint64(31))) | np.uint64(1)


class ArraySplitter:
    """Finds the pieces of many safe texts at once, as positions and 64-bit fingerprints in arrays.

    A fingerprint is a polynomial over the characters, got from prefix sums; two of a worker's
    distinct pieces (a million at most) share one with a chance of 1 in 10^7.
    """

    def __init__(self, splitter: Splitter):
        self.attach = not splitter.lower  # a space joins the piece after it, and blanks are pieces
        kinds = np.zeros(0x2100, np.uint8)
        for c in map(chr, range(len(kinds))):
            kind = unicodedata.category(c)[0]
            kinds[ord(c)] = _SPACE if c == " " else _BLANK if c in "\t\n\r" else {"L": _LETTER, "N": _NUMBER}.get(kind, _OTHER)
        kinds[0] = _BREAK
        self.kinds, self.values = kinds, _random_values(len(kinds))
        self._powers(1 << 16)

    def _powers(self, n: int) -> None:
        inverse = np.uint64(pow(int(_MULTIPLIER), -1, 1 << 64))
        with np.errstate(over="ignore"):
            self.power = np.concatenate(([np.uint64(1)], np.cumprod(np.full(n, _MULTIPLIER))))
            self.inverse = np.concatenate(([np.uint64(1)], np.cumprod(np.full(n, inverse))))

    def split(self, joined: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(starts, ends, fingerprints) in a string of texts with a zero character before and after each."""
        codes = np.frombuffer(joined.encode("utf-16-le"), "<u2")
        n = len(codes)
        if n >= len(self.power):
            self._powers(n)
        kind = self.kinds[codes]
        blank = (kind == _SPACE) | (kind == _BLANK)
        start = np.ones(n, bool)
        start[1:] = kind[1:] != kind[:-1]
        if self.attach:
            text = kind <= _OTHER
            start[1:] &= ~((kind[:-1] == _SPACE) & text[1:])  # the space before is the start
            inner = blank[1:] & blank[:-1]
            start[1:][inner] = False
            last = np.zeros(n, bool)
            last[:-1] = blank[:-1] & text[1:]
            start |= last
        else:
            start |= kind == _NUMBER
        for at in np.nonzero((codes == 39) & start)[0].tolist():
            two, one = joined[at + 1 : at + 3], joined[at + 1 : at + 2]
            size = 2 if one and one in "stmd" else 3 if two in ("re", "ve", "ll") else 0
            if size:
                start[at + 1 : at + size] = False
                if kind[at + size] == _LETTER:
                    start[at + size] = True
        starts = np.nonzero(start)[0]
        ends = np.append(starts[1:], n)
        keep = kind[starts] != _BREAK
        if not self.attach:
            keep &= ~blank[starts]
        starts, ends = starts[keep], ends[keep]
        sums = np.empty(n + 1, np.uint64)
        sums[0] = 0
        np.cumsum(self.values[codes] * self.power[:n], out=sums[1:])
        return starts, ends, (sums[ends] - sums[starts]) * self.inverse[starts]


class PieceEncoder:
    """Encodes texts with the tokenizers library, each distinct piece once.

    The cache is bounded: beyond `max_pieces` distinct pieces it starts anew.
    """

    def __init__(self, path: str, max_pieces: int = 500_000):
        from tokenizers import Tokenizer

        self.splitter = Splitter(path)
        self.arrays = ArraySplitter(self.splitter) if self.splitter.known else None
        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.max_pieces = max_pieces
        self._reset()

    def _reset(self) -> None:
        self.known = np.empty(0, np.uint64)  # fingerprints in ascending order, and what number each has
        self.number = np.empty(0, np.int64)
        self.pool = np.empty(1 << 16, np.int32)
        self.used = 0
        self.start = np.empty(0, np.int64)
        self.count = np.empty(0, np.int64)

    def _learn(self, new: list[str]) -> None:
        for at in range(0, len(new), 16_384):
            part = new[at : at + 16_384]
            # As words of pre-tokenized sequences many pieces share one result object.
            groups = [part[k : k + 1024] for k in range(0, len(part), 1024)]
            made = self.library.encode_batch(groups, is_pretokenized=True, add_special_tokens=False)
            counts = np.concatenate([np.bincount(np.array(e.word_ids, np.int64), minlength=len(g)) for g, e in zip(groups, made)])
            ids = np.concatenate([np.array(e.ids, np.int32) for e in made])
            if self.used + len(ids) > len(self.pool):
                self.pool = np.concatenate((self.pool[: self.used], np.empty(len(ids) + self.used, np.int32)))
            self.pool[self.used : self.used + len(ids)] = ids
            self.start = np.concatenate((self.start, self.used + np.cumsum(counts) - counts))
            self.count = np.concatenate((self.count, counts))
            self.used += len(ids)

    def _numbers(self, joined: str, starts: np.ndarray, ends: np.ndarray, prints: np.ndarray) -> np.ndarray:
        order = np.argsort(prints)
        ordered = prints[order]
        head = np.empty(len(ordered), bool)
        head[:1], head[1:] = True, ordered[1:] != ordered[:-1]
        distinct = ordered[head]
        at = np.searchsorted(self.known, distinct)
        found = at < len(self.known)
        found[found] = self.known[at[found]] == distinct[found]
        numbers = np.empty(len(distinct), np.int64)
        numbers[found] = self.number[at[found]]
        fresh = np.nonzero(~found)[0]
        if len(fresh):
            first = order[np.nonzero(head)[0][fresh]]
            numbers[fresh] = len(self.count) + np.arange(len(fresh))
            self.known = np.insert(self.known, at[fresh], distinct[fresh])
            self.number = np.insert(self.number, at[fresh], numbers[fresh])
            self._learn([joined[a:b] for a, b in zip(starts[first].tolist(), ends[first].tolist())])
        out = np.empty(len(prints), np.int64)
        out[order] = numbers[np.cumsum(head) - 1]
        return out

    def _safe(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        if len(self.known) > self.max_pieces:
            self._reset()
        joined = "\0" + "\0".join(texts) + "\0"
        if self.splitter.lower:
            joined = joined.lower()
        starts, ends, prints = self.arrays.split(joined)
        borders = np.cumsum([0, *(len(t) + 1 for t in texts)])
        at = np.searchsorted(starts, borders)
        pieces = self._numbers(joined, starts, ends, prints) if len(starts) else np.empty(0, np.int64)
        counts = self.count[pieces]
        before = np.concatenate(([0], np.cumsum(counts)))
        ids = self.pool[np.repeat(self.start[pieces] - before[:-1], counts) + np.arange(before[-1])]
        return ids, before[at[1:]] - before[at[:-1]]

    def encode(self, texts: list[str], end: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """All ids one after another, and the number of ids of each text; `end` closes each text.

        Texts that aren't safe to split here go to the library whole.
        """
        safe = [self.splitter.safe(t) for t in texts]
        ids, n_safe = self._safe([t for t, ok in zip(texts, safe) if ok])
        n_tokens = n_safe
        if not all(safe):
            own = iter(np.split(ids, np.cumsum(n_safe)[:-1]))
            parts = [next(own) if ok else np.array(self.library.encode(t, add_special_tokens=False).ids, np.int32) for t, ok in zip(texts, safe)]
            n_tokens = np.fromiter(map(len, parts), np.int64, len(parts))
            ids = np.concatenate(parts)
        if end is not None:
            ids = np.insert(ids, np.cumsum(n_tokens), end)
            n_tokens = n_tokens + 1
        return ids, n_tokens


@lru_cache(maxsize=4)
def piece_encoder(path: str) -> PieceEncoder:
    """One encoder for each file and Python worker."""
    return PieceEncoder(path)


def chunks(texts: list[str], chars: int = 500_000):
    """Slices of the list with about so many characters, one text at least."""
    at = size = 0
    for k, t in enumerate(texts):
        size += len(t)
        if size >= chars:
            yield at, k + 1
            at, size = k + 1, 0
    if at < len(texts):
        yield at, len(texts)
