"""N-gram Jaccard join: word-shingle sets, size-aware heavy-light candidates, exact verification.

1. Screening. A block of documents counts, for half of all shingles (those with an even
   hash), which occur in no other document. A document of s shingles that links must share
   ceil(threshold * s) of them, so one with too many of its own can't link. What a block sends
   are distinct 32-bit keys within a bucket, so a shingle of many documents counts once for a
   block; a false match of keys only lets a document stay.
2. Documents that stay are read again; identical sets become one (its smallest id).
3. Candidates. Sets up to a boundary size name all their subsets of the sizes that a partner
   could share; larger sets name the rarest shingles of which a partner must share one. The
   boundary is the one with the least cost of subsets plus inverted lists. A list of one set
   is dropped.
4. Links. First every set is compared with one pivot of each of its lists; then only sets
   that are not yet connected are compared, with further pivots, and finally all pairs of a
   list that the components, the sizes, bitmaps of the sets and the triangle inequality of the
   Jaccard distance leave open. A pair inside one component can't change the result.
5. Components of the links, then every document gets that of its set.

Every comparison is exact on 64-bit shingle hashes.

Defined cases: null, empty and blank texts have an empty set and link with nothing; texts of
fewer words have one shingle; repeated rows of one id give the same row again; a null id keeps
its n_shingles and a null component; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import join_facts, materialize, pack, release, releasing, shuffle_partitions, text_or_empty, unpack, tidy
from .components import components
from .hashing import mix, set_print, shingle_sets

BLOCK_BYTES = 6_000_000
CELL = 256
#: Rows of one side of a group that a task pairs with as many of the other side.
GROUP_ROWS = 512
#: Longs in a set's bitmap.
BITS = 16
#: Pivots that a group of near copies has in each round after the first.
PIVOTS = 8
#: Ids up to which a semi-join broadcasts them (16 bytes each); beyond, both sides are shuffled.
BROADCAST_IDS = 2_000_000


def needed(s: int, t: int, percent: int) -> int:
    """Shared shingles that sets of s and t need: 100 * o >= percent * (s + t - o)."""
    return -(-percent * (s + t) // (100 + percent))


def least_shared(s: int, percent: int) -> int:
    return -(-percent * s // 100)


# ---------------------------------------------------------------- screening

SCREEN = "block long, bucket int, singles binary, owners binary, multiples binary, ids binary, sizes binary, even binary, shared binary, prints binary"


def _screen(docs: DataFrame, buckets: int, shingle: int, percent: int) -> DataFrame:
    """Rows of each block: one with its documents, and one for each bucket in which it found shared keys.

    Before the match a block's rows are one for each bucket (its keys) and one with a negative
    bucket (its documents), which passes through.
    """

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids: list[int] = []
        sizes: list[int] = []
        prints: list[tuple[int, int]] = []
        seen: dict[tuple[int, int], int] = {}
        tokens: list[np.ndarray] = []
        owners: list[int] = []
        held = seq = part = 0

        def flush():
            nonlocal ids, sizes, prints, seen, tokens, owners, held, seq
            block = (part << 24) + seq
            even = np.zeros(len(ids), np.int64)
            shared = np.zeros(len(ids), np.int64)
            if tokens:
                key = np.concatenate(tokens)
                owner = np.repeat(np.array(owners, np.int64), [len(t) for t in tokens])
                even = np.bincount(owner, minlength=len(ids))
                order = np.argsort(key, kind="stable")
                key, owner = key[order], owner[order]
                head = np.concatenate(([True], key[1:] != key[:-1]))
                size = np.diff(np.append(np.nonzero(head)[0], len(key)))
                many = np.repeat(size > 1, size)
                shared = np.bincount(owner[many], minlength=len(ids))
                single, multiple = ~many, head & many
                for values, who, kind in ((key[single], owner[single], 0), (key[multiple], None, 1)):
                    bucket = ((values >> np.uint64(40)) % np.uint64(buckets)).astype(np.int64)
                    order = np.argsort(bucket, kind="stable") if who is None else np.lexsort((who, bucket))
                    cuts = np.searchsorted(bucket[order], np.arange(buckets + 1))
                    short = (values[order] >> np.uint64(8)).astype("<u4")
                    if kind == 0:
                        sent = [(short[a:b].tobytes(), who[order][a:b].astype("<u4").tobytes()) for a, b in zip(cuts[:-1], cuts[1:])]
                    else:
                        sent = [(*x, short[a:b].tobytes()) for x, a, b in zip(sent, cuts[:-1], cuts[1:])]
                full = [(k, *x) for k, x in enumerate(sent) if x[0] or x[2]]
                yield pd.DataFrame({"block": block, "bucket": [x[0] for x in full], "singles": [x[1] for x in full], "owners": [x[2] for x in full], "multiples": [x[3] for x in full], "ids": None, "sizes": None, "even": None, "shared": None, "prints": None})
            yield pd.DataFrame({"block": [block], "bucket": [-1 - block % 1_000_003], "singles": [None], "owners": [None], "multiples": [None], "ids": [pack(ids, "<i8")], "sizes": [pack(sizes, "<i4")], "even": [pack(even, "<i4")], "shared": [pack(shared, "<i4")], "prints": [pack(prints, "<i8")]})
            ids, sizes, prints, seen, tokens, owners, held, seq = [], [], [], {}, [], [], 0, seq + 1

        for frame in frames:
            if not len(frame):
                continue
            part = int(frame["part"].iloc[0])
            keys, texts = frame["id"].tolist(), frame["content"].tolist()
            for a, b in _slices(texts):
                for key, own in zip(keys[a:b], shingle_sets(texts[a:b], shingle)):
                    if len(own):
                        p = set_print(own)
                        if p not in seen:
                            seen[p] = len(ids)
                            tokens.append(own[(own & np.uint64(1)) == 0])
                            owners.append(len(ids))
                    else:
                        p = (0, 0)
                    ids.append(key)
                    sizes.append(len(own))
                    prints.append(p)
                held += sum(map(len, texts[a:b]))
                if held >= BLOCK_BYTES:
                    yield from flush()
        if ids:
            yield from flush()

    sent = docs.withColumn("part", F.spark_partition_id()).mapInPandas(releasing(run), SCREEN)
    return materialize(sent.groupBy("bucket").applyInPandas(_match_bucket, MATCHED), "screen")


def _slices(texts: list[bytes], size: int = 400_000):
    at = n = 0
    for k, t in enumerate(texts):
        n += len(t)
        if n >= size:
            yield at, k + 1
            at, n = k + 1, 0
    if at < len(texts):
        yield at, len(texts)


MATCHED = "block long, found binary, ids binary, sizes binary, even binary, shared binary, prints binary"


def _match_bucket(rows: pd.DataFrame) -> pd.DataFrame:
    """For each block, how many more shared keys each document has in this bucket."""
    if rows["bucket"].iloc[0] < 0:
        return rows.assign(found=None)[["block", "found", "ids", "sizes", "even", "shared", "prints"]]
    singles = [unpack(x, "<u4") for x in rows["singles"]]
    multiples = [unpack(x, "<u4") for x in rows["multiples"]]
    key = np.concatenate(singles + multiples)
    # A multiple counts as two, so that it is shared on its own.
    weight = np.concatenate([np.ones(sum(map(len, singles)), np.int8), np.full(sum(map(len, multiples)), 2, np.int8)])
    order = np.argsort(key)
    ordered = key[order]
    head = np.nonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))[0]
    total = np.add.reduceat(weight[order].astype(np.int64), head)
    shared = np.empty(len(key), bool)
    shared[order] = np.repeat(total > 1, np.diff(np.append(head, len(key))))
    out, at = [], 0
    for block, own, owners in zip(rows["block"], singles, rows["owners"]):
        hit = unpack(owners, "<u4")[shared[at : at + len(own)]]
        at += len(own)
        if len(hit):
            out.append((block, hit.tobytes(), None, None, None, None, None))
    return pd.DataFrame(out, columns=["block", "found", "ids", "sizes", "even", "shared", "prints"]).astype({"block": "int64"})


def _survivors(screened: DataFrame, percent: int) -> DataFrame:
    """Ids of documents that may link; of identical sets in a block only the first."""
    def settle(rows: pd.DataFrame) -> pd.DataFrame:
        m = rows[rows["ids"].notna()].iloc[0]
        ids, sizes, even, shared = (unpack(m[c], t) for c, t in (("ids", "<i8"), ("sizes", "<i4"), ("even", "<i4"), ("shared", "<i4")))
        shared = shared.astype(np.int64)
        for x in rows["found"].dropna():
            shared += np.bincount(unpack(x, "<u4"), minlength=len(ids))
        prints = unpack(m["prints"], "<i8").reshape(-1, 2)
        _, first = np.unique(prints, axis=0, return_index=True)
        stays = np.zeros(len(ids), bool)
        stays[first] = True
        allowed = sizes - -(-percent * sizes.astype(np.int64) // 100)
        stays &= (sizes > 0) & (shared >= even - allowed)
        return pd.DataFrame({"id": ids[stays]})

    return screened.groupBy("block").applyInPandas(settle, "id long")


# ---------------------------------------------------------------- candidates

def subset_sizes(s: int, boundary: int, percent: int) -> list[int]:
    """Sizes of the subsets that a set of s names: what it shares with each size up to the boundary."""
    partners = [t for t in range(1, boundary + 1) if needed(s, t, percent) <= min(s, t)]
    return sorted({needed(s, t, percent) for t in partners})


def subset_keys(tokens: np.ndarray, boundary: int, percent: int) -> np.ndarray:
    out = [np.empty(0, np.uint64)]
    for c in subset_sizes(len(tokens), boundary, percent):
        chosen = tokens[np.array(list(combinations(range(len(tokens)), c)), np.int64)]
        out.append(mix(mix(chosen + np.uint64(c)).sum(axis=1, dtype=np.uint64) + np.uint64(c)))
    return np.concatenate(out)


def choose_boundary(counts: dict[int, int], list_costs: dict[int, float], percent: int, most: int = 12) -> int:
    """The size up to which naming subsets costs less than scanning inverted lists.

    `counts`: sets of each size; `list_costs`: sum of the lengths of the lists that those sets
    would scan.
    """
    def cost(boundary: int) -> float:
        light = sum(n * sum(comb(s, c) for c in subset_sizes(s, boundary, percent)) for s, n in counts.items() if s <= boundary)
        return light + sum(x for s, x in list_costs.items() if s > boundary or s > percent * (boundary + 1) // 100)

    return min(range(most + 1), key=lambda b: (cost(b), b))


_LISTS = "key long, id long, size int, place int, rest int, df int"


def _rare_first(sets: DataFrame, percent: int, blocks: int) -> DataFrame:
    """Each set's rarest shingles, so many that a linked set must share one of them.

    Blocks of sets send their shingles to buckets, which answer with the number of sets that
    have each; a shingle of one set alone is left out. `place` counts from the rarest, `rest`
    is the number of shared shingles after it.
    """
    dealt = sets.select(F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("long").alias("block"), "id", "tokens")

    def parts(rows: pd.DataFrame) -> tuple[pd.DataFrame, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        rows = rows.sort_values("id")
        tokens = [unpack(x, "<u8") for x in rows["tokens"]]
        key = np.concatenate(tokens)
        owner = np.repeat(np.arange(len(rows)), [len(t) for t in tokens])
        bucket = (mix(key) % np.uint64(blocks)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        return rows, key[order], owner[order], np.searchsorted(bucket[order], np.arange(blocks + 1)), np.array([len(t) for t in tokens])

    def send(rows: pd.DataFrame) -> pd.DataFrame:
        _, key, _, cuts, _ = parts(rows)
        full = [k for k in range(blocks) if cuts[k + 1] > cuts[k]]
        return pd.DataFrame({"block": rows["block"].iloc[0], "bucket": full, "keys": [key[cuts[k] : cuts[k + 1]].tobytes() for k in full]}).astype({"bucket": "int32"})

    def count(rows: pd.DataFrame) -> pd.DataFrame:
        own = [unpack(x, "<u8") for x in rows["keys"]]
        _, of, n = np.unique(np.concatenate(own), return_inverse=True, return_counts=True)
        df = n[of].astype("<u4")
        cuts = np.cumsum([len(x) for x in own])[:-1]
        return pd.DataFrame({"block": rows["block"], "bucket": rows["bucket"], "df": [x.tobytes() for x in np.split(df, cuts)]})

    def choose(rows: pd.DataFrame, counted: pd.DataFrame) -> pd.DataFrame:
        rows, key, owner, _, sizes = parts(rows)
        df = np.concatenate([unpack(x, "<u4") for x in counted.sort_values("bucket")["df"]]).astype(np.int64)
        shared = df > 1
        key, owner, df = key[shared], owner[shared], df[shared]
        order = np.lexsort((key, df, owner))
        key, owner, df = key[order], owner[order], df[order]
        has = np.bincount(owner, minlength=len(rows))
        place = np.arange(len(key)) - (np.cumsum(has) - has)[owner] + 1
        alone = sizes - has
        # Shingles of this set alone come first in its order, but can't match anything.
        prefix = sizes - -(-percent * sizes // 100) + 1 - alone
        keep = place <= prefix[owner]
        key, owner, df, place = key[keep], owner[keep], df[keep], place[keep]
        return pd.DataFrame({"key": key.view(np.int64), "id": rows["id"].to_numpy()[owner], "size": sizes[owner], "place": place, "rest": has[owner] - place, "df": df}).astype({"size": "int32", "place": "int32", "rest": "int32", "df": "int32"})

    sent = dealt.groupBy("block").applyInPandas(send, "block long, bucket int, keys binary")
    counted = sent.groupBy("bucket").applyInPandas(count, "block long, bucket int, df binary")
    return dealt.groupBy("block").cogroup(counted.groupBy("block")).applyInPandas(choose, _LISTS)


def _candidate_lists(sets: DataFrame, percent: int) -> DataFrame:
    """(key, id, size, place, rest) of all lists with more than one set; place 1 is a set's rarest list."""
    lists = materialize(_rare_first(sets, percent, shuffle_partitions(sets.sparkSession)), "lists")
    small = lists.where("size <= 16").groupBy("size").agg(F.sum("df").alias("cost")).collect()
    counts = {r["size"]: r["count"] for r in sets.where("size <= 16").groupBy("size").count().collect()}
    boundary = choose_boundary(counts, {r["size"]: float(r["cost"]) for r in small}, percent)
    # A set whose partners are all light is in no inverted list.
    heavy = lists.where(F.col("size") * 100 >= percent * (boundary + 1)).select("key", "id", "size", "place", "rest")

    def light(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for i, s, blob in zip(f["id"], f["size"], f["tokens"]):
                keys = np.unique(subset_keys(unpack(blob, "<u8"), boundary, percent))
                yield pd.DataFrame({"key": keys.view(np.int64), "id": i, "size": s, "place": np.arange(1, len(keys) + 1), "rest": s}).astype({"size": "int32", "place": "int32", "rest": "int32"})

    if boundary:
        subsets = sets.where(F.col("size") <= boundary).select("id", "size", "tokens").mapInPandas(light, "key long, id long, size int, place int, rest int")
        heavy = heavy.unionByName(subsets)
    both = heavy.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key")
    return materialize(heavy.join(both, "key"), "lists")


def _can_link(x: str, y: str, percent: int):
    """Whether sizes and places of a common key leave enough shingles to share.

    Before the key both have at most the smaller place less one in common, after it the smaller
    rest. (A subset's key has the whole size as its rest and never fails.)
    """
    col = lambda side, name: F.col(f"{side}.{name}")
    most = F.least(col(x, "place"), col(y, "place")) + F.least(col(x, "rest"), col(y, "rest"))
    total = col(x, "size") + col(y, "size")
    return (F.least(col(x, "size"), col(y, "size")) * 100 >= F.greatest(col(x, "size"), col(y, "size")) * percent) & (most * (100 + percent) >= total * percent)


# ---------------------------------------------------------------- verification

_PAIRS = "a long, b long, shared int, size_a int, size_b int"


def _verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Exact overlap of each pair (a, b): the sets `a` travel once for each cell of partners `b`.

    Cells hold at most about CELL partners, so a pivot of many sets is many cells.
    """
    n = pairs.groupBy("a").agg(F.count("*").alias("n"))
    salted = pairs.join(n, "a").withColumn("cell", F.pmod(F.xxhash64("b"), F.ceil(F.col("n") / CELL).cast("long")).cast("int"))
    left = n.select("a", F.explode(F.sequence(F.lit(0), (F.ceil(F.col("n") / CELL) - 1).cast("int"))).alias("cell")).join(sets.select(F.col("id").alias("a"), "tokens"), "a").select("a", "cell", F.col("a").alias("b"), "tokens", F.lit(True).alias("own"))
    right = salted.join(sets.select(F.col("id").alias("b"), "tokens"), "b").select("a", "cell", "b", "tokens", F.lit(False).alias("own"))

    def overlap(rows: pd.DataFrame) -> pd.DataFrame:
        own = rows["own"].to_numpy()
        base = unpack(rows["tokens"].to_numpy()[own][0], "<u8")
        others = rows[~own]
        if not len(others):  # no partner fell into this cell
            return pd.DataFrame(columns=["a", "b", "shared", "size_a", "size_b"]).astype({"a": "int64", "b": "int64", "shared": "int64", "size_a": "int32", "size_b": "int32"})
        blobs = [unpack(x, "<u8") for x in others["tokens"]]
        sizes = np.fromiter(map(len, blobs), np.int64, len(blobs))
        flat = np.concatenate(blobs)
        at = np.minimum(np.searchsorted(base, flat), len(base) - 1)
        hits = np.concatenate(([0], np.cumsum(base[at] == flat)))
        ends = np.cumsum(sizes)
        return pd.DataFrame({"a": rows["a"].iloc[0], "b": others["b"].to_numpy(), "shared": hits[ends] - hits[ends - sizes], "size_a": len(base), "size_b": sizes})

    return left.unionByName(right).groupBy("a", "cell").applyInPandas(overlap, _PAIRS)


def _linked(percent: int):
    return F.col("shared") * 100 >= (F.col("size_a") + F.col("size_b") - F.col("shared")) * percent


#: What a list has of a set.
SET = ("id", "size", "place", "rest", "label")


def _pivots(lists: DataFrame, seed: int) -> DataFrame:
    """(key, p): of each list the set with the smallest hash.

    With seed 0 the hash is of the set alone, so that a group of near copies meets the same
    pivot in all its lists; other seeds spread a group's lists over a few pivots.
    """
    salt = F.xxhash64("id", F.lit(seed)) if seed == 0 else F.xxhash64("id", F.pmod("key", F.lit(PIVOTS)), F.lit(seed))
    return lists.groupBy("key").agg(F.min(F.struct(salt.alias("h"), *SET)).alias("p"))


def find_links(lists: DataFrame, sets: DataFrame, percent: int, rounds: int = 3) -> DataFrame:
    """Links (a, b) whose components are those of all pairs that reach the threshold.

    In each round the sets of a list are compared with its pivot, which then leaves the list:
    it has met all the others. What the rounds leave is compared pair by pair.
    """
    lists = lists.withColumn("label", F.col("id"))
    n = lists.count()
    found: list[DataFrame] = []
    for seed in range(rounds):
        tidy(sets.sparkSession)
        # One join tells both which pairs to compare and what stays of the lists.
        met = join_facts(lists, _pivots(lists, seed), "key", n).where("id <> p.id")
        met = materialize(met.select("key", *SET, *(F.col(f"p.{c}").alias(f"p_{c}") for c in SET)), "met", n)
        own, pivot = F.struct(*SET).alias("x"), F.struct(*(F.col(f"p_{c}").alias(c) for c in SET)).alias("p")
        pairs = met.where("label <> p_label").select(own, pivot).where(_can_link("x", "p", percent)).select(F.col("p.id").alias("a"), F.col("x.id").alias("b")).distinct()
        pairs = materialize(_without(pairs, found), "pairs")
        found.append(materialize(_verify(pairs, sets, percent), "compared"))
        links = _union(found).where(_linked(percent)).select("a", "b")
        label = components(links, links.count())
        rest = met.select("key", "id", "size", "place", "rest")
        rest = rest.join(label.select("id", "label"), "id", "left").withColumn("label", F.coalesce("label", "id"))
        # A list whose sets are all connected has nothing left to tell.
        rest = materialize(rest, "rest", n)
        open_keys = rest.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high").select("key")
        lists = materialize(join_facts(rest, open_keys, "key", n).select("key", "id", "size", "place", "rest", "label"), "lists", n)
        n = lists.count()
        if not n:
            return _union(found).where(_linked(percent)).select("a", "b")
    tidy(sets.sparkSession)
    pairs = materialize(_without(_remaining(lists, sets, found, percent), found), "pairs")
    found.append(materialize(_verify(pairs, sets, percent), "compared"))
    return _union(found).where(_linked(percent)).select("a", "b")


def _without(pairs: DataFrame, found: list[DataFrame]) -> DataFrame:
    """Pairs that weren't compared yet, in either order."""
    if not found:
        return pairs
    done = _union(found).select("a", "b")
    return pairs.join(done.unionByName(done.select(F.col("b").alias("a"), F.col("a").alias("b"))), ["a", "b"], "left_anti")


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def bitmap(tokens: np.ndarray) -> np.ndarray:
    """BITS longs with the bit of each shingle set."""
    bits = np.zeros(64 * BITS, np.uint8)
    bits[((tokens >> np.uint64(20)) % np.uint64(64 * BITS)).astype(np.int64)] = 1
    return np.packbits(bits, bitorder="little").view("<i8")


def _remaining(lists: DataFrame, sets: DataFrame, found: list[DataFrame], percent: int) -> DataFrame:
    """All pairs of a list that sizes and components leave, less those that surely fall short.

    A bit that one bitmap has and the other has not stands for a shingle of one set alone, so
    it bounds what they share. And both sets' distances to a pivot p that both were compared
    with bound their own from below: d(a, b) >= |d(a, p) - d(b, p)|.
    """
    away = 1 - F.col("shared") / (F.col("size_a") + F.col("size_b") - F.col("shared"))
    # Of the pivots that a set met, the one that met most sets: a group of near copies agrees on it.
    popular = found[0].groupBy("a").agg(F.count("*").alias("n"))
    first = found[0].join(popular, "a").select(F.col("b").alias("id"), F.col("a").alias("pivot"), away.alias("d"), "n").groupBy("id").agg(F.max(F.struct("n", "pivot", "d")).alias("near"))
    bits = sets.select("id", *(F.get("bits", F.lit(k)).alias(f"bits{k}") for k in range(BITS)))
    x = lists.join(first, "id", "left").join(bits, "id")
    limit = 1 - percent / 100 + 1e-9

    def enough(x: str, y: str):
        only = sum((F.bit_count(F.col(f"{x}.bits{k}").bitwiseAND(F.bitwise_not(F.col(f"{y}.bits{k}")))) for k in range(BITS)), F.lit(0))
        return (F.col(f"{x}.size") - only) * (100 + percent) >= (F.col("l.size") + F.col("r.size")) * percent

    def pairs(rows: DataFrame, key: str, other) -> DataFrame:
        # Of a large group the component with the most sets is one side only, as inside it nothing
        # is open, and the sides meet in a grid of cells with at most about GROUP_ROWS of each.
        sizes = rows.groupBy(key, "label").agg(F.count("*").alias("n")).groupBy(key).agg(F.sum("n").alias("total"), F.max(F.struct("n", "label")).alias("most"))
        parts = lambda n: F.greatest(F.ceil(n / GROUP_ROWS), F.lit(1)).cast("int")
        large = materialize(sizes.where(F.col("total") > GROUP_ROWS).select(key, F.col("most.label").alias("major"), parts(F.col("total") - F.col("most.n")).alias("tall"), parts(F.col("total")).alias("wide")), "large")
        few = large.count() <= BROADCAST_IDS
        rows = rows.join(F.broadcast(large) if few else large, key, "left").withColumns({"tall": F.coalesce("tall", F.lit(1)), "wide": F.coalesce("wide", F.lit(1))})
        place = lambda side: F.pmod(F.xxhash64("id"), F.col(side)).cast("int")
        every = lambda side: F.explode(F.sequence(F.lit(0), F.col(side) - 1))
        minor = rows.where("major is null or label <> major").withColumn("i", place("tall")).withColumn("j", every("wide"))
        other_side = rows.withColumn("j", place("wide")).withColumn("i", every("tall"))
        on = F.expr(f"l.{key} = r.{key} and l.i = r.i and l.j = r.j and l.label <> r.label and (l.major is not null or l.id < r.id)")
        pair = minor.alias("l").join(other_side.alias("r"), on & other & enough("l", "r") & enough("r", "l"))
        return pair.select(F.least("l.id", "r.id").alias("a"), F.greatest("l.id", "r.id").alias("b"))

    # Sets that met the same pivot first, as a group of near copies does, form their pairs once
    # there; only the others form them in each list that they share.
    same = F.coalesce(F.col("l.near.pivot") == F.col("r.near.pivot"), F.lit(False))
    by_list = pairs(x, "key", ~same & _can_link("l", "r", percent))
    met = x.where("near is not null").select("id", "size", "label", F.col("near.pivot").alias("pivot"), F.col("near.d").alias("d"), *(f"bits{k}" for k in range(BITS))).dropDuplicates(["id"])
    by_pivot = pairs(met, "pivot", F.abs(F.col("l.d") - F.col("r.d")) <= limit)
    return by_list.unionByName(by_pivot).distinct()


# ---------------------------------------------------------------- the operator

def near_duplicates(df: DataFrame, percent: int = 75, shingle: int = 5, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    spark = df.sparkSession
    docs = df.select(F.col(id_column).cast("long").alias("id"), F.encode(text_or_empty(text_column), "UTF-8").alias("content"))
    known = docs.where("id is not null")
    screened = _screen(known, shuffle_partitions(spark), shingle, percent)

    def open_members(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for ids, sizes, prints in zip(f["ids"], f["sizes"], f["prints"]):
                p = unpack(prints, "<i8").reshape(-1, 2)
                yield pd.DataFrame({"id": unpack(ids, "<i8"), "size": unpack(sizes, "<i4"), "p": p[:, 0], "q": p[:, 1]})

    members = screened.where("ids is not null").select("ids", "sizes", "prints").mapInPandas(open_members, "id long, size int, p long, q long")
    classes = members.where("size > 0").groupBy("p", "q", "size").agg(F.min("id").alias("class"))
    survivors = materialize(_survivors(screened, percent).distinct(), "survivors")

    def make_sets(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            texts = f["content"].tolist()
            for a, b in _slices(texts):
                own = shingle_sets(texts[a:b], shingle)
                prints = [set_print(x) for x in own]
                yield pd.DataFrame({"id": f["id"].iloc[a:b].to_numpy(), "size": [len(x) for x in own], "p": [x[0] for x in prints], "q": [x[1] for x in prints], "tokens": [x.astype("<u8").tobytes() for x in own], "bits": [bitmap(x) for x in own]})

    few = survivors.count() <= BROADCAST_IDS
    again = known.join(F.broadcast(survivors) if few else survivors, "id", "left_semi").mapInPandas(releasing(make_sets), "id long, size int, p long, q long, tokens binary, bits array<long>")
    sets = again.groupBy("p", "q", "size").agg(F.min_by("tokens", "id").alias("tokens"), F.min_by("bits", "id").alias("bits")).join(classes, ["p", "q", "size"]).select(F.col("class").alias("id"), "size", "tokens", "bits")
    sets = materialize(sets, "sets")
    lists = _candidate_lists(sets, percent)
    links = find_links(lists, sets, percent)
    tidy(spark)
    label = components(links, links.count()).select(F.col("id").alias("class"), "label")
    named = members.join(classes, ["p", "q", "size"], "left").join(label, "class", "left")
    out = named.select(F.col("id").alias("doc_id"), F.col("size").cast("long").alias("n_shingles"), F.coalesce("label", "class", "id").alias("component_id"))
    return out.unionByName(_without_id(docs, shingle))


def _without_id(docs: DataFrame, shingle: int) -> DataFrame:
    def sizes(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            own = shingle_sets(f["content"].tolist(), shingle)
            yield pd.DataFrame({"doc_id": pd.array([None] * len(f), "Int64"), "n_shingles": [len(x) for x in own], "component_id": pd.array([None] * len(f), "Int64")})

    return docs.where("id is null").mapInPandas(sizes, "doc_id long, n_shingles long, component_id long")


def keep_one(df: DataFrame, id_column: str = "doc_id", **options) -> DataFrame:
    """All columns of the rows that stay: of each group of near duplicates the smallest id."""
    groups = near_duplicates(df, id_column=id_column, **options)
    dropped = materialize(groups.where("component_id <> doc_id").select(F.col("doc_id").alias("_dropped")).distinct(), "dropped")
    few = dropped.count() <= BROADCAST_IDS
    return df.join(F.broadcast(dropped) if few else dropped, df[id_column] == dropped["_dropped"], "left_anti")
