"""Removal of long repeated substrings with a logarithmic family of suffix arrays.

A window is a string of `length` bytes inside one document. Of the grams of `gram` bytes in a
window the one with the smallest hash is its anchor; that depends on the window's content
alone, so equal windows have equal anchors at equal places. The windows of one anchor are
neighbours, and the bytes that they cover are the anchor's context. So suffixes need indexing
at anchors only, about one in thirteen.

1. Screening. A block of documents finds which anchors (32-bit keys within a bucket) occur in
   several documents; what is sent are a block's distinct keys. False matches only let an
   anchor stay.
2. Documents with such anchors are read again, dealt into blocks, and each block sends its
   distinct contexts, with the smallest doc_id that has each, to the bucket of the anchor.
3. In a bucket, contexts that are equal as a whole are one entry. Where an anchor has several
   contexts, these arrive in batches, ascending by doc_id. Each batch is scanned against the
   suffix arrays of the batches before it, which tells the smallest doc_id of every window; what
   it has of new windows becomes a suffix array (places in suffix order over `length` bytes), and
   arrays of equal size merge geometrically.
4. The blocks learn the smallest doc_id of each window of their contexts and remove the bytes
   of those that a smaller document has.

All comparisons of step 3 are of contents. Blocks and buckets are as many as shuffle partitions
or more, so that neither has over about `group_bytes` of text; raise that with the executors'
memory, as every block sends to every bucket.

Defined cases: a null text is empty; rows of equal doc_id don't remove each other's bytes; a
null doc_id takes no part and keeps its text; texts shorter than a window are kept; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, pack, release, releasing, shuffle_partitions, text_or_empty, unpack
from .hashing import BYTES, MULTIPLIER, join, mix, prefix_sums, span_hashes

LENGTH, GRAM = 50, 24
BLOCK_BYTES = 12_000_000
#: Text of one block when documents are read again.
GROUP_BYTES = 64_000_000
#: Windows of one batch, and windows of a level that are copied at a time.
BATCH, STRETCH = 200_000, 65_536
_HIGH = np.uint64(0xFFFFFFFF00000000)
_LOW = np.uint64(0xFFFFFFFF)


def slices(texts: list[bytes], size: int = 400_000):
    at = n = 0
    for k, t in enumerate(texts):
        n += len(t)
        if n >= size:
            yield at, k + 1
            at, n = k + 1, 0
    if at < len(texts):
        yield at, len(texts)


class Anchors:
    """Anchors of some texts, in order: document, key, and first and last window of each.

    `data` has all texts with one byte between them; positions refer to it.
    """

    def __init__(self, texts: list[bytes], length: int = LENGTH, gram: int = GRAM):
        self.data, self.borders = join(texts)
        n, span = len(self.data), length - gram + 1
        if n < length:
            self.doc = self.first = self.last = np.empty(0, np.int64)
            self.key = np.empty(0, np.uint64)
            return
        sums = prefix_sums(self.data)
        at = np.arange(n - gram + 1)
        grams = span_hashes(sums, at, at + gram)
        least = (grams & _HIGH) | at.astype(np.uint64)
        width = 1
        while 2 * width <= span:
            least = np.minimum(least[:-width], least[width:])
            width *= 2
        if width < span:
            least = np.minimum(least[: len(least) - (span - width)], least[span - width :])
        doc = np.repeat(np.arange(len(texts)), np.diff(self.borders))
        window = np.arange(n - length + 1)
        doc = doc[: len(window)]
        window = window[window + length < self.borders[doc + 1]]
        anchor = (least[window] & _LOW).astype(np.int64)
        head = np.ones(len(window), bool)
        head[1:] = (anchor[1:] != anchor[:-1]) | (window[1:] != window[:-1] + 1)
        heads = np.nonzero(head)[0]
        self.first = window[heads]
        self.last = window[np.append(heads[1:], len(window)) - 1] if len(heads) else heads
        self.doc = doc[self.first]
        self.key = grams[anchor[heads]]


def bucket_of(keys: np.ndarray, buckets: int) -> np.ndarray:
    return ((keys >> np.uint64(40)) % np.uint64(buckets)).astype(np.int64)


def short_key(keys: np.ndarray) -> np.ndarray:
    return (keys >> np.uint64(8)).astype("<u4")


def content_prints(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """A number for the bytes of each short span, one byte of all spans at a time."""
    out = np.zeros(len(starts), np.uint64)
    factor, least, most = np.uint64(1), int(sizes.min()), int(sizes.max())
    for k in range(most):
        value = BYTES[data[np.minimum(starts + k, len(data) - 1)]] * factor
        if k >= least:
            value[sizes <= k] = 0
        out += value
        with np.errstate(over="ignore"):
            factor = factor * MULTIPLIER
    return mix(out)


def grouped(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first item of each distinct content, number of each item's content), compared byte by byte."""
    if not len(starts):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    prints = content_prints(data, starts, sizes)
    _, first, of = np.unique(prints, return_index=True, return_inverse=True)
    base = starts[first[of]]
    same = bool((sizes[first[of]] == sizes).all())
    for a in range(0, len(starts) if same else 0, 100_000):
        own, other, n = starts[a : a + 100_000], base[a : a + 100_000], sizes[a : a + 100_000]
        moved = np.nonzero(own != other)[0]
        at = np.arange(int(n.max()))
        for b in range(0, len(moved), 20_000):
            k = moved[b : b + 20_000]
            inside = at < n[k, None]
            x, y = np.minimum(own[k, None] + at, len(data) - 1), np.minimum(other[k, None] + at, len(data) - 1)
            same = same and bool(((data[x] == data[y]) | ~inside).all())
    if not same:  # two contents share a fingerprint: number them by content
        raw, number = data.tobytes(), {}
        of = np.array([number.setdefault(raw[x : x + n], len(number)) for x, n in zip(starts.tolist(), sizes.tolist())])
        _, first = np.unique(of, return_index=True)
    return first, of


def gathered(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The bytes of the spans one after another."""
    return data[np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))]


# ---------------------------------------------------------------- screening

SCREEN = "block long, bucket int, singles binary, owners binary, multiples binary, ids binary"


def _screen(docs: DataFrame, buckets: int, length: int, gram: int) -> DataFrame:
    """A block's rows: one for each bucket (its keys), and one with a negative bucket (its documents)."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids: list[int] = []
        keys: list[np.ndarray] = []
        owners: list[np.ndarray] = []
        held = seq = part = 0

        def flush():
            nonlocal ids, keys, owners, held, seq
            block = (part << 24) + seq
            key, owner = np.concatenate(keys), np.concatenate(owners)
            order = np.argsort(key, kind="stable")  # owners ascend already
            key, owner = key[order], owner[order]
            once = np.ones(len(key), bool)
            once[1:] = (key[1:] != key[:-1]) | (owner[1:] != owner[:-1])
            key, owner = key[once], owner[once]
            head = np.ones(len(key), bool)
            head[1:] = key[1:] != key[:-1]
            size = np.diff(np.append(np.nonzero(head)[0], len(key)))
            many = np.repeat(size > 1, size)
            rows = {}
            for values, who in ((key[~many], owner[~many]), (key[many & head], None)):
                bucket = bucket_of(values, buckets)
                order = np.argsort(bucket, kind="stable") if who is None else np.lexsort((who, bucket))
                cuts = np.searchsorted(bucket[order], np.arange(buckets + 1))
                short = short_key(values[order])
                for k, (a, b) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist())):
                    if b > a:
                        row = rows.setdefault(k, [b"", b"", b""])
                        if who is None:
                            row[2] = short[a:b].tobytes()
                        else:
                            row[0], row[1] = short[a:b].tobytes(), who[order[a:b]].astype("<u4").tobytes()
            yield pd.DataFrame({"block": block, "bucket": list(rows), "singles": [r[0] for r in rows.values()], "owners": [r[1] for r in rows.values()], "multiples": [r[2] for r in rows.values()], "ids": None})
            # What several documents of the block share is known here already.
            yield pd.DataFrame({"block": [block], "bucket": [-1 - block % 1_000_003], "singles": [short_key(key[many]).tobytes()], "owners": [owner[many].astype("<u4").tobytes()], "multiples": [None], "ids": [pack(ids, "<i8")]})
            ids, keys, owners, held, seq = [], [], [], 0, seq + 1

        for frame in frames:
            if not len(frame):
                continue
            part = int(frame["part"].iloc[0])
            own, texts = frame["id"].tolist(), frame["content"].tolist()
            for a, b in slices(texts):
                found = Anchors(texts[a:b], length, gram)
                keys.append(found.key)
                owners.append(found.doc + len(ids))
                ids += own[a:b]
                held += sum(map(len, texts[a:b]))
                if held >= BLOCK_BYTES:
                    yield from flush()
        if ids:
            yield from flush()

    return docs.withColumn("part", F.spark_partition_id()).mapInPandas(releasing(run), SCREEN)


_MATCHED = "block long, keys binary, owners binary, ids binary"


def _match_bucket(rows: pd.DataFrame) -> pd.DataFrame:
    """For each block its keys of this bucket that another block has as well, with their documents."""
    if rows["bucket"].iloc[0] < 0:  # what the blocks know of their documents
        return rows[["block", "singles", "owners", "ids"]].rename(columns={"singles": "keys"})
    singles = [unpack(x, "<u4") for x in rows["singles"]]
    multiples = [unpack(x, "<u4") for x in rows["multiples"]]
    key = np.concatenate(singles + multiples)
    weight = np.ones(len(key), np.int8)
    weight[sum(map(len, singles)) :] = 2
    order = np.argsort(key)
    ordered = key[order]
    head = np.nonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))[0]
    total = np.add.reduceat(weight[order].astype(np.int64), head)
    shared = np.empty(len(key), bool)
    shared[order] = np.repeat(total > 1, np.diff(np.append(head, len(key))))
    out, at = [], 0
    for block, own, owners in zip(rows["block"], singles, rows["owners"]):
        hit = shared[at : at + len(own)]
        at += len(own)
        if hit.any():
            out.append((block, own[hit].tobytes(), unpack(owners, "<u4")[hit].tobytes(), None))
    return pd.DataFrame(out, columns=["block", "keys", "owners", "ids"]).astype({"block": "int64"})


def _marks(screened: DataFrame) -> DataFrame:
    """(id, keys) of the documents that have anchors in common with others."""
    matched = screened.groupBy("bucket").applyInPandas(_match_bucket, _MATCHED)

    def settle(rows: pd.DataFrame) -> pd.DataFrame:
        ids = unpack(next(x for x in rows["ids"] if x is not None), "<i8")
        keys = np.concatenate([unpack(x, "<u4") for x in rows["keys"]])
        owners = np.concatenate([unpack(x, "<u4") for x in rows["owners"]])
        order = np.argsort(owners, kind="stable")
        keys, owners = keys[order], owners[order]
        docs, first = np.unique(owners, return_index=True)
        return pd.DataFrame({"id": ids[docs], "keys": [x.tobytes() for x in np.split(keys, first[1:])] if len(docs) else []})

    return matched.groupBy("block").applyInPandas(settle, "id long, keys binary")


# ---------------------------------------------------------------- contexts and their index

class Contexts:
    """The distinct contexts of a block's marked anchors by bucket, and where each occurs.

    `spots`: for each occurrence the text, its first window there and the context's number;
    `least`: for each context the smallest id that has it in this block.
    """

    def __init__(self, docs: pd.DataFrame, marks: pd.DataFrame, length: int, gram: int, buckets: int):
        docs = docs.sort_values(["id", "content"], kind="stable")
        self.ids, self.texts = docs["id"].to_numpy(), docs["content"].tolist()
        known: dict[int, list[bytes]] = {}
        for i, k in zip(marks["id"].tolist(), marks["keys"]):
            known.setdefault(int(i), []).append(k)
        text, first, size, key, place = [], [], [], [], []
        data: list[np.ndarray] = []
        total = 0
        marked = [k for k, i in enumerate(self.ids.tolist()) if i in known]
        for a, b in slices([self.texts[k] for k in marked]):
            own = marked[a:b]
            found = Anchors([self.texts[k] for k in own], length, gram)
            # One sorted list of (document, key) instead of a look-up for each document.
            want = np.concatenate([(np.uint64(n) << np.uint64(32)) | unpack(z, "<u4").astype(np.uint64) for n, k in enumerate(own) for z in known[int(self.ids[k])]])
            have = (found.doc.astype(np.uint64) << np.uint64(32)) | short_key(found.key).astype(np.uint64)
            hit = np.nonzero(np.isin(have, want))[0]
            text.append(np.array(own, np.int64)[found.doc[hit]])
            first.append(found.first[hit] - found.borders[found.doc[hit]])
            size.append(found.last[hit] - found.first[hit] + length)
            key.append(found.key[hit])
            place.append(found.first[hit] + total)
            data.append(found.data)
            total += len(found.data)
        cat = lambda x, t: np.concatenate(x) if x else np.empty(0, t)
        self.text, self.first, sizes, keys, places = cat(text, np.int64), cat(first, np.int64), cat(size, np.int64), cat(key, np.uint64), cat(place, np.int64)
        self.data = cat(data, np.uint8)
        lead, of = grouped(self.data, places, sizes)
        # Contexts by bucket: a context's number is then known from its bucket and its place there.
        bucket = bucket_of(keys[lead], buckets)
        order = np.argsort(bucket, kind="stable")
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        self.context = rank[of]
        lead = lead[order]
        self.keys, self.sizes, self.starts = keys[lead], sizes[lead], places[lead]
        self.cuts = np.searchsorted(bucket[order], np.arange(buckets + 1))
        self.least = np.full(len(lead), np.iinfo(np.int64).max)
        np.minimum.at(self.least, self.context, self.ids[self.text])

    def sent(self, block: int) -> Iterator[tuple]:
        for k in np.nonzero(np.diff(self.cuts))[0].tolist():
            own = slice(self.cuts[k], self.cuts[k + 1])
            columns = self.least[own].astype("<i8").view(np.uint8).reshape(-1, 8).T.tobytes()
            yield block, k, len(self.sizes[own]), zlib.compress(short_key(self.keys[own]).tobytes() + self.sizes[own].astype("<u2").tobytes() + columns + gathered(self.data, self.starts[own], self.sizes[own]).tobytes(), 1)


class SuffixLevels:
    """A logarithmic family of suffix arrays over the windows of `data`.

    A level has the places of its windows in suffix order, compared over `length` bytes, and the
    document of each; no two levels share a window. A batch that arrives is scanned against the
    levels there are, its new windows become a level, and levels of the same order of magnitude
    merge, so there are as many levels as the logarithm of the batches. Copies of windows are
    made for one stretch of a level at a time.
    """

    def __init__(self, data: np.ndarray, length: int = LENGTH):
        self.data, self.length = data, length
        self.levels: list[tuple[np.ndarray, np.ndarray, int]] = []  # places, documents, rank

    def windows(self, places: np.ndarray) -> np.ndarray:
        rows = np.lib.stride_tricks.sliding_window_view(self.data, self.length)[places]
        return np.ascontiguousarray(rows).view(f"S{self.length}").ravel()

    def _scan(self, level: np.ndarray, ordered: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where each of the `ordered` windows belongs in the level, and whether it is there."""
        at, hit = np.zeros(len(ordered), np.int64), np.zeros(len(ordered), bool)
        stretch = np.searchsorted(self.windows(level[::STRETCH]), ordered, "right") - 1
        cuts = np.searchsorted(stretch, np.arange(stretch[-1] + 2)).tolist()
        for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:])):
            if b > a:
                own = self.windows(level[k * STRETCH : (k + 1) * STRETCH])
                found = np.searchsorted(own, ordered[a:b])
                at[a:b] = k * STRETCH + found
                hit[a:b] = own[np.minimum(found, len(own) - 1)] == ordered[a:b]
        return at, hit

    def arrive(self, places: np.ndarray, docs: np.ndarray) -> np.ndarray:
        """The smallest document of each window of the batch, among it and all batches before.

        Batches come in ascending order of documents, so no later batch lowers an answer.
        """
        if not len(places):
            return docs
        windows = self.windows(places)
        order = np.argsort(windows, kind="stable")
        windows = windows[order]
        head = np.ones(len(windows), bool)
        head[1:] = windows[1:] != windows[:-1]
        heads = np.nonzero(head)[0]
        windows, least = windows[heads], np.minimum.reduceat(docs[order], heads)
        new = np.ones(len(heads), bool)
        for level, known, _ in self.levels:
            at, hit = self._scan(level, windows)
            least[hit] = np.minimum(least[hit], known[at[hit]])
            new &= ~hit
        if new.any():
            self.levels.append((places[order][heads][new], least[new], int(np.log2(new.sum()))))
        while len(self.levels) > 1 and self.levels[-1][2] >= self.levels[-2][2]:
            (q, e, r), (p, d, o) = self.levels.pop(), self.levels.pop()
            at = np.concatenate([self._scan(p, self.windows(q[k : k + STRETCH]))[0] for k in range(0, len(q), STRETCH)])
            self.levels.append((np.insert(p, at, q), np.insert(d, at, e), int(np.log2(len(p) + len(q)))))
        out = np.empty(len(places), np.int64)
        out[order] = np.repeat(least, np.diff(np.append(heads, len(places))))
        return out


CONTEXTS = "block long, bucket int, n int, packed binary"
REPLIES = "block long, bucket int, packed binary"


def _resolve_bucket(length: int):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("block")
        counts = rows["n"].to_numpy()
        keys, sizes, docs, contents = [], [], [], []
        for n, packed in zip(counts.tolist(), rows["packed"]):
            raw = zlib.decompress(packed)
            keys.append(np.frombuffer(raw, "<u4", n))
            sizes.append(np.frombuffer(raw, "<u2", n, 4 * n))
            docs.append(np.ascontiguousarray(np.frombuffer(raw, np.uint8, 8 * n, 6 * n).reshape(8, n).T).view("<i8").ravel())
            contents.append(np.frombuffer(raw, np.uint8, offset=14 * n))
        key, size, doc, data = np.concatenate(keys), np.concatenate(sizes).astype(np.int64), np.concatenate(docs), np.concatenate(contents)
        start = np.cumsum(size) - size
        lead, of = grouped(data, start, size)
        least = np.full(len(lead), np.iinfo(np.int64).max)
        np.minimum.at(least, of, doc)
        _, anchor, n = np.unique(key[lead], return_inverse=True, return_counts=True)
        # Only where an anchor has several contexts can windows have a smaller document than their context.
        several = np.nonzero(n[anchor] > 1)[0]
        # Batches are ranges of documents, in ascending order, of about BATCH windows.
        several = several[np.argsort(least[several], kind="stable")]
        batch = np.cumsum(size[lead[several]] - length + 1) // BATCH
        levels = SuffixLevels(data, length)
        runs: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for part in np.split(several, np.nonzero(np.diff(batch))[0] + 1) if len(several) else []:
            n = size[lead[part]] - length + 1
            begin = np.cumsum(n) - n
            found = levels.arrive(np.repeat(start[lead[part]] - begin, n) + np.arange(int(n.sum())), np.repeat(least[part], n))
            head = np.ones(len(found), bool)
            head[1:] = found[1:] != found[:-1]
            head[begin] = True
            heads = np.nonzero(head)[0]
            which = np.searchsorted(begin, heads, "right") - 1
            spans = np.diff(np.append(heads, len(found)))
            cuts = np.searchsorted(which, np.arange(len(part) + 1))
            for k, c in enumerate(part.tolist()):
                x, y = cuts[k], cuts[k + 1]
                if y - x > 1 or found[heads[x]] != least[c]:
                    runs[c] = spans[x:y], found[heads[x:y]]
        odd = np.zeros(len(lead), bool)
        odd[list(runs)] = True
        out = []
        ends = np.cumsum(counts)
        bucket = int(rows["bucket"].iloc[0])
        for block, a, b in zip(rows["block"].tolist(), (ends - counts).tolist(), ends.tolist()):
            own = of[a:b]
            tell = np.nonzero(odd[own] | (least[own] != doc[a:b]))[0]
            if not len(tell):
                continue  # the block knows it
            parts = [runs.get(c) or ((s,), (d,)) for c, s, d in zip(own[tell].tolist(), (size[a:b][tell] - length + 1).tolist(), least[own[tell]].tolist())]
            n = np.fromiter((len(x[0]) for x in parts), np.int64, len(parts))
            spans = np.concatenate([x[0] for x in parts])
            values = np.concatenate([x[1] for x in parts])
            out.append((block, bucket, zlib.compress(pack([len(tell)], "<u4") + pack(tell, "<u4") + pack(n, "<u4") + pack(spans, "<u4") + pack(values, "<i8"), 1)))
        return pd.DataFrame(out, columns=["block", "bucket", "packed"]).astype({"block": "int64", "bucket": "int32"})

    return run


RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def _remove(found: Contexts, replies: pd.DataFrame, length: int) -> Iterator[tuple[int, bytes, bytes, int]]:
    """(id, text, what is left of it, removed runs) of each of the block's texts."""
    number, runs, spans, values = [np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for bucket, packed in zip(replies["bucket"].tolist(), replies["packed"]):
        raw = zlib.decompress(packed)
        n = int(np.frombuffer(raw, "<u4", 1)[0])
        number.append(np.frombuffer(raw, "<u4", n, 4).astype(np.int64) + found.cuts[int(bucket)])
        own = np.frombuffer(raw, "<u4", n, 4 + 4 * n).astype(np.int64)
        runs.append(own)
        total = int(own.sum())
        spans.append(np.frombuffer(raw, "<u4", total, 4 + 8 * n).astype(np.int64))
        values.append(np.frombuffer(raw, "<i8", total, 4 + 8 * n + 4 * total))
    number, runs, spans, values = map(np.concatenate, (number, runs, spans, values))
    # Runs of every context: those told, and one run of the block's own smallest id for the others.
    m = len(found.sizes)
    told = np.zeros(m, bool)
    told[number] = True
    rest = np.nonzero(~told)[0]
    owner = np.concatenate((np.repeat(number, runs), rest))
    spans = np.concatenate((spans, found.sizes[rest] - length + 1))
    values = np.concatenate((values, found.least[rest]))
    order = np.argsort(owner, kind="stable")
    owner, spans, values = owner[order], spans[order], values[order]
    begin = np.searchsorted(owner, np.arange(m + 1))
    before = np.cumsum(spans) - spans
    offset = before - before[begin[owner]] if len(owner) else before
    n = (begin[1:] - begin[:-1])[found.context]
    run = np.repeat(begin[found.context] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
    text = np.repeat(found.text, n)
    low = np.repeat(found.first, n) + offset[run]
    high = low + spans[run] - 1 + length
    gone = values[run] < found.ids[text]
    text, low, high = text[gone], low[gone], high[gone]
    # On one axis with a gap between texts, the union of all spans is a running maximum.
    sizes = np.fromiter(map(len, found.texts), np.int64, len(found.texts))
    base = np.cumsum(sizes + 2) - (sizes + 2)
    low, high = low + base[text], high + base[text]
    order = np.argsort(low, kind="stable")
    text, low, high = text[order], low[order], np.maximum.accumulate(high[order]) if len(order) else high
    head = np.ones(len(low), bool)
    head[1:] = low[1:] > high[:-1]
    heads = np.nonzero(head)[0]
    tails = np.append(heads[1:], len(low)) - 1 if len(heads) else heads
    text, low, high = text[heads], low[heads] - base[text[heads]], high[tails] - base[text[heads]]
    cuts = np.searchsorted(text, np.arange(len(found.texts) + 1)).tolist()
    low, high = low.tolist(), high.tolist()
    for k, (doc, content) in enumerate(zip(found.ids.tolist(), found.texts)):
        a, b = cuts[k], cuts[k + 1]
        if a == b:
            yield doc, content, content, 0
        else:
            yield doc, content, b"".join([content[x:y] for x, y in zip([0, *high[a:b]], [*low[a:b], len(content)])]), b - a


def remove_repeats(df: DataFrame, length: int = LENGTH, gram: int = GRAM, id_column: str = "doc_id", text_column: str = "text", keep_text: bool = False, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row; `keep_text` adds what is left."""
    docs = df.select(F.col(id_column).cast("long").alias("id"), F.encode(text_or_empty(text_column), "UTF-8").alias("content"))
    known = docs.where("id is not null")
    total = known.agg(F.sum(F.octet_length("content"))).first()[0] or 0
    n = max(shuffle_partitions(df.sparkSession), -(-total // group_bytes))
    block = F.pmod(F.xxhash64("id"), F.lit(n)).cast("long").alias("block")
    marks = materialize(_marks(_screen(known, n, length, gram)).select(block, "id", "keys"), "marks")
    # Both uses below share one exchange of the texts.
    texts = known.select(block, "id", "content").groupBy("block")

    def send(key: tuple, texts: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        rows = list(Contexts(texts, own, length, gram, n).sent(int(key[0]))) if len(texts) and len(own) else []
        release()
        return pd.DataFrame(rows, columns=["block", "bucket", "n", "packed"]).astype({"block": "int64", "bucket": "int32", "n": "int32"})

    sent = texts.cogroup(marks.groupBy("block")).applyInPandas(send, CONTEXTS)
    replies = sent.groupBy("bucket").applyInPandas(_resolve_bucket(length), REPLIES)
    nothing = lambda kind, name: F.lit(None).cast(kind).alias(name)
    told = marks.select("block", "id", "keys", nothing("int", "bucket"), nothing("binary", "packed")).unionByName(replies.select("block", nothing("long", "id"), nothing("binary", "keys"), "bucket", "packed"))
    schema = RESULT + (", kept binary" if keep_text else "")

    def finish(texts: pd.DataFrame, told: pd.DataFrame) -> pd.DataFrame:
        rows = []
        if len(texts):
            is_mark = told["keys"].notna()
            found = Contexts(texts, told[is_mark], length, gram, n)
            for doc, text, kept, spans in _remove(found, told[~is_mark], length):
                rows.append((doc, len(text), len(text) - len(kept), spans, hashlib.sha256(kept).hexdigest()) + ((kept,) if keep_text else ()))
        release()
        return pd.DataFrame(rows, columns=[c.split()[0] for c in schema.split(", ")]).astype({"doc_id": "int64"})

    changed = texts.cogroup(told.groupBy("block")).applyInPandas(finish, schema)
    as_is = docs.where("id is null").select(F.col("id").alias("doc_id"), F.octet_length("content").cast("long").alias("n_bytes"), F.lit(0).cast("long").alias("n_removed"), F.lit(0).cast("long").alias("n_spans"), F.sha2("content", 256).alias("kept_sha256"), *([F.col("content").alias("kept")] if keep_text else []))
    return changed.unionByName(as_is)
