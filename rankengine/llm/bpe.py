"""BPE encoding and decoding by a pair occurrence index.

The distinct pieces of a partition's texts lie one after another in one symbol array. An
index maps the rank of each mergeable pair to all its positions there; a heap holds the active
ranks. Taking ranks in ascending order, all positions of a pair are merged at once, and the
positions of the pairs that arise left and right of them enter the lists of their ranks.
Stale positions are recognised when their list comes up.

Defined cases: a null or empty text has no ids and decodes to the empty string; repeated rows
and null ids give a row each; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import releasing, text_or_empty
from .words import Splitter, _Index, chunks


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class PairIndexEncoder:
    """Encodes distinct pieces of text; vocabulary and merges come from a tokenizer file."""

    def __init__(self, path: str):
        self.splitter = Splitter(path)
        model = self.splitter.spec["model"]
        vocabulary, suffix = model["vocab"], model.get("end_of_word_suffix") or ""
        self.tokens: dict[int, str] = {i: t for t, i in vocabulary.items()} | {i: t for t, i in self.splitter.added.items()}
        symbols = byte_symbols()
        self.of_byte = np.array([vocabulary[s] for s in symbols], np.int64)
        self.of_last = np.array([vocabulary[s + suffix] for s in symbols], np.int64)
        self.n = max(self.tokens) + 1
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.left = np.array([vocabulary[a] for a, _ in pairs], np.int64)
        self.right = np.array([vocabulary[b] for _, b in pairs], np.int64)
        self.merged = np.array([vocabulary[a + b] for a, b in pairs], np.int64)
        keys = self.left * self.n + self.right
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks = keys[order], order

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, -1 where no merge exists."""
        key = left * self.n + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], -1)

    def encode(self, pieces: list[str]) -> list[list[int]]:
        raw = [p.encode() for p in pieces]
        sizes = np.fromiter(map(len, raw), np.int64, len(raw))
        data = np.frombuffer(b"".join(raw), np.uint8)
        n = len(data)
        if not n:
            return [[] for _ in pieces]
        ends = np.cumsum(sizes)
        # One sentinel before and after; a symbol of -1 ends a chain of neighbours.
        symbol = self.of_byte[data]
        last = ends[sizes > 0] - 1
        symbol[last] = self.of_last[data[last]]
        symbol = np.append(symbol, -1)
        after = np.arange(1, n + 1)
        after[last] = n
        before = np.arange(-1, n - 1)
        before[(ends - sizes)[sizes > 0]] = n
        after, before = np.append(after, n), np.append(before, n)

        lists: dict[int, list[np.ndarray]] = {}
        active: list[int] = []

        def enter(positions: np.ndarray) -> None:
            partner = symbol[after[positions]]
            ok = partner >= 0
            positions, partner = positions[ok], partner[ok]
            ranks = self.rank(symbol[positions], partner)
            ok = ranks >= 0
            positions, ranks = positions[ok], ranks[ok]
            if not len(ranks):
                return
            order = np.argsort(ranks, kind="stable")
            positions, ranks = positions[order], ranks[order]
            cuts = np.nonzero(np.diff(ranks))[0] + 1
            for r, part in zip(ranks[np.concatenate(([0], cuts))].tolist(), np.split(positions, cuts)):
                if r in lists:
                    lists[r].append(part)
                else:
                    lists[r] = [part]
                    heapq.heappush(active, r)

        enter(np.arange(n))
        while active:
            r = heapq.heappop(active)
            found = lists.pop(r)
            at = found[0] if len(found) == 1 else np.unique(np.concatenate(found))
            a, b = self.left[r], self.right[r]
            at = at[(symbol[at] == a) & (symbol[after[at]] == b)]
            if a == b and len(at) > 1:
                at = self._leftmost(at, after)
            if not len(at):
                continue
            gone = after[at]
            beyond = after[gone]
            symbol[at] = self.merged[r]
            symbol[gone] = -2
            after[at] = beyond
            before[beyond] = at
            left = before[at]
            enter(np.unique(np.concatenate((left[left < n], at))))
        keep = symbol[:n] >= 0
        ids = symbol[:n][keep]
        counts = np.concatenate(([0], np.cumsum(keep)))
        bounds = counts[np.concatenate(([0], ends))].tolist()
        flat = ids.tolist()
        return [flat[x:y] for x, y in zip(bounds[:-1], bounds[1:])]

    @staticmethod
    def _leftmost(at: np.ndarray, after: np.ndarray) -> np.ndarray:
        """Of a run of positions that overlap each other, every second one from the left."""
        at = np.sort(at)
        joined = np.concatenate(([False], after[at[:-1]] == at[1:]))
        start = np.maximum.accumulate(np.where(joined, 0, np.arange(len(at))))
        return at[(np.arange(len(at)) - start) % 2 == 0]

    def decode(self, ids) -> str:
        """The tokens' strings joined by one space, as for a file that names no decoder."""
        return " ".join(self.tokens[i] for i in ids if i in self.tokens)


@lru_cache(maxsize=2)
def pair_encoder(path: str) -> PairIndexEncoder:
    return PairIndexEncoder(path)


class TextCoder:
    """Whole texts to ids through the distinct pieces; the pieces' cache is bounded."""

    def __init__(self, path: str, max_chars: int = 2_500_000):
        self.encoder = pair_encoder(path)
        self.max_chars = max_chars
        self.reset()

    def reset(self) -> None:
        self.index, self.chars = _Index(), 0

    def numbers(self, texts: list[str]) -> list[np.ndarray]:
        number, split = self.index.__getitem__, self.encoder.splitter.split_any
        return [np.fromiter(map(number, pieces), np.int32, len(pieces)) for pieces in map(split, texts)]

    def learn(self) -> list[list[int]]:
        """Encode what is new; the ids of the new pieces."""
        new, self.index.pending = self.index.pending, []
        made = self.encoder.encode(["" if isinstance(p, int) else p for p in new])
        made = [[p] if isinstance(p, int) else x for p, x in zip(new, made)]
        self.chars += sum(1 if isinstance(p, int) else len(p) for p in new)
        return made


CODES = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encode_documents(df: DataFrame, tokenizer: str, id_column: str = "doc_id", text_column: str = "text", keep_ids: bool = False, batch_chars: int = 16_000_000) -> DataFrame:
    """Per document the count of ids and digests of ids and decoded text; `keep_ids` adds ids and text."""
    docs = df.select(F.col(id_column).cast("long").alias("doc_id"), text_or_empty(text_column).alias("text"))
    schema = CODES + (", ids array<int>, decoded string" if keep_ids else "")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        coder = TextCoder(tokenizer)
        shown: list[str] = []  # ids of each piece as text
        decoded: list[str] = []
        n_ids: list[int] = []
        kept: list[list[int]] = []
        held: list[tuple] = []
        chars = 0

        def flush():
            nonlocal shown, decoded, n_ids, kept, held, chars
            for ids in coder.learn():
                shown.append(" ".join(map(str, ids)))
                decoded.append(coder.encoder.decode(ids))
                n_ids.append(len(ids))
                if keep_ids:
                    kept.append(ids)
            sizes = np.array(n_ids, np.int64)
            rows = []
            for doc, pieces in held:
                own = pieces[sizes[pieces] > 0].tolist()
                a = hashlib.sha256(" ".join(map(shown.__getitem__, own)).encode()).hexdigest()
                text = " ".join(map(decoded.__getitem__, own))
                row = (doc, int(sizes[own].sum()), a, hashlib.sha256(text.encode()).hexdigest())
                rows.append(row + (([i for p in own for i in kept[p]], text) if keep_ids else ()))
            made = pd.DataFrame(rows, columns=[f.split()[0] for f in schema.split(", ")]).astype({"doc_id": "Int64"})
            held, chars = [], 0
            if coder.chars > coder.max_chars:
                coder.reset()
                shown, decoded, n_ids, kept = [], [], [], []
            return made

        for frame in frames:
            texts, keys = frame["text"].tolist(), [None if pd.isna(d) else int(d) for d in frame["doc_id"]]
            for a, b in chunks(texts):
                held += zip(keys[a:b], coder.numbers(texts[a:b]))
                chars += sum(map(len, texts[a:b]))
                if chars >= batch_chars:
                    yield flush()
        if held:
            yield flush()

    return docs.mapInPandas(releasing(run), schema)
