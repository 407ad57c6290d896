"""Each operator against a brute-force version, on odd texts, repeated rows and empty tables."""

import hashlib
import random
import re
import struct
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

P = pytest.importorskip("rankengine._tokenizer_assets")
SPACE = "[\x20\x09-\x0d]+"


def library(name):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(P.path(name))


def crc(ids):
    return zlib.crc32(struct.pack(f"<{len(ids)}I", *ids))


def test_token_files(spark, docs, rows, empty):
    from rankengine.llm.token_store import read_tokens, write_tokens

    path, t = P.path("byte_bpe_50k.json"), library("byte_bpe_50k.json")
    got = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in read_tokens(write_tokens(docs, path, shard_tokens=500)).collect()}
    want, at = {}, 0
    for doc, text, *_ in sorted(rows):
        ids = t.encode(text or "", add_special_tokens=False).ids + [0]
        want[doc] = (at, len(ids), crc(ids))
        at += len(ids)
    assert got == want
    assert read_tokens(write_tokens(empty, path)).collect() == []


def test_frame_of_reference_blocks():
    from rankengine.llm.token_store import Shard, encode_shard

    rng = np.random.default_rng(3)
    for n in (0, 1, 255, 256, 257, 5000):
        ids = rng.integers(0, 300, n).astype(np.uint32)
        if n > 300:
            ids[::97] = rng.integers(0, 2**32, len(ids[::97]), dtype=np.uint64).astype(np.uint32)  # outliers
            ids[300:600] = 7  # a block of no width
        shard = Shard(encode_shard(ids, [1, None], np.array([n, 0])))
        assert (shard.ids() == ids).all() and shard.doc_ids == [1, None]
        assert (shard.ids(n // 3, n // 2) == ids[n // 3 : n // 2]).all()
        assert n < 300 or shard.head["n_exceptions"].sum() > 0


def test_bpe(spark, docs, rows, empty):
    from rankengine.llm.bpe import encode_documents

    path, t = P.path("word_bpe_49k.json"), library("word_bpe_49k.json")
    got = {r.doc_id: r for r in encode_documents(docs, path, keep_ids=True).collect()}
    for doc, text, *_ in rows:
        ids = t.encode(text or "", add_special_tokens=False).ids
        decoded = t.decode(ids, skip_special_tokens=False)
        r = got[doc]
        assert (list(r.ids), r.decoded) == (ids, decoded), text
        assert r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest() and r.decoded_sha256 == hashlib.sha256(decoded.encode()).hexdigest()
    assert len(got) == len(rows) and encode_documents(empty, path).collect() == []


def test_bpe_overlapping_pairs():
    from rankengine.llm.bpe import pair_encoder

    t, e = library("word_bpe_49k.json"), pair_encoder(P.path("word_bpe_49k.json"))
    words = ["a" * n for n in range(1, 40)] + ["ha" * n for n in range(1, 12)] + ["zzzzaazz", "lololol"]
    assert e.encode(words) == [t.encode(w, add_special_tokens=False).ids for w in words]


@pytest.mark.parametrize("limits", [dict(), dict(tokens=64, segments=3, loss=64), dict(tokens=64, segments=50, loss=40)])
def test_packing(spark, docs, rows, empty, limits):
    from rankengine.llm.packing import pack

    path, t = P.path("word_bpe_49k.json"), library("word_bpe_49k.json")
    size = limits.get("tokens", 4096)
    pieces, sequences = defaultdict(list), defaultdict(list)
    for r in pack(docs, path, **limits).collect():
        pieces[r.doc_id].append(r)
        sequences[r.sequence_id].append(r)
    for doc, text, *_ in rows:
        ids, at = t.encode(text or "", add_special_tokens=False).ids + [2], 0
        for r in sorted(pieces[doc], key=lambda r: r.start):
            assert r.start == at and r.ids_crc32 == crc(ids[at : at + r.length]) and r.doc_tokens == len(ids)
            at += r.length
        assert at == len(ids)
    for own in sequences.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= min(size, limits.get("loss", size)) and at & (at - 1) == 0  # full or a power of two: no padding
        assert len(own) <= limits.get("segments", 1024)
    assert pack(empty, path).collect() == []


def test_packing_counts_loss_bearing_tokens(spark, docs, rows):
    from pyspark.sql import functions as F

    from rankengine.llm.packing import VectorPacker, pack

    t = library("word_bpe_49k.json")
    size = {d: len(t.encode(text or "", add_special_tokens=False).ids) + 1 for d, text, *_ in rows}
    prompt = {d: (None, -3, 0, n // 2, n - 1, n, n + 9)[d // 2 % 7] for d, n in size.items()}
    masked = docs.withColumn("prompt", F.create_map(*(F.lit(x) for d, p in prompt.items() if p is not None for x in (d, p)))[F.col("doc_id")])
    got = pack(masked.coalesce(1), P.path("word_bpe_49k.json"), tokens=64, segments=50, loss=24, prompt_column="prompt").collect()
    sequences, pieces = defaultdict(list), defaultdict(list)
    for r in got:
        assert r.loss_tokens == sum(k >= (prompt[r.doc_id] or 0) for k in range(r.start, r.start + r.length))
        sequences[r.sequence_id].append(r)
        pieces[r.doc_id].append((r.start, r.length))
    for d, n in size.items():
        assert [k for s, m in sorted(pieces[d]) for k in range(s, s + m)] == list(range(n))
    for own in sequences.values():
        at = sum(r.length for r in own)
        assert at <= 64 and at & (at - 1) == 0 and sum(r.loss_tokens for r in own) <= 24
    assert any(sum(r.length for r in own) == 64 for own in sequences.values())  # prompts fill what the loss limit leaves

    packer = VectorPacker(64, 50, 24)
    packer.prompts = {0: 40, 1: 30}
    packer.place([(0, 0, 50), (1, 0, 44)])
    packer.flush()
    assert [sum(n for _, _, n in own) for own in packer.closed] == [64, 16, 8, 4, 2]  # 14 tokens move, without loss


def test_main_text(spark, empty):
    from rankengine.llm.html_text import extract, main_text

    page = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style></head><body><header><h1>Site</h1></header><nav><ul><li><a href="/a">A</a><li><a href=b>B</a></ul></nav>
      <div class="cookie-notice"><p>We use cookies, really.</p></div><article><h1>Head &amp; more</h1><p>One <b>bold</b>,   and a&nbsp;break<br>here.<p>Two: never closed &lt;tag&gt;<script>var t="</p>";</script>
      <div class="comments"><p>First! A comment.</p></div></article><aside><p>Side, long text.</p></aside><form><p>Name</p></form><footer>&copy; x</footer></body></html>"""
    assert main_text(page) == "Head & more One bold, and a break here. Two: never closed <tag>"
    assert main_text("") == main_text("<nav>menu</nav>") == "" and main_text("just text") == "just text"
    assert main_text("<p>cut <a hre") == "cut"
    df = spark.createDataFrame([(1, "u", page), (2, None, None), (2, None, None)], "page_id long, url string, html string")
    got = sorted((r.page_id, r.url or "", r.n_chars) for r in extract(df).collect())
    assert got == [(1, "u", len(main_text(page))), (2, "", 0), (2, "", 0)]
    assert extract(df.limit(0)).collect() == []


def test_main_text_without_article():
    from rankengine.llm.html_text import main_text

    body = "".join(f"<p>Sentence number {k}, with some words; and more of them.</p>" for k in range(6))
    page = f"<body><div id=top><a href=x>one</a> <a href=y>two</a></div><div class=story>{body}</div><div class=links><p><a href=1>Link</a></p><p><a href=2>Link</a></p></div></body>"
    text = main_text(page)
    assert text.startswith("Sentence number 0") and "Link" not in text and "one" not in text and text.count("Sentence") == 6


def story(n, start=0):
    return "".join(f"<p>Sentence number {k}, with some words; and more of them, as stories have.</p>" for k in range(start, start + n))


def test_main_text_is_chosen_by_paths():
    from rankengine.llm.html_text import main_text

    card = "<article><p>Small card.</p></article>"
    text = main_text(f"<body><div class=story>{story(6)}</div><div class=more>{card}</div></body>")
    assert text.count("Sentence") == 6
    text = main_text(f"<body><div class=w-1/2>{story(5)}</div><div class=extra>{story(3, 5)}</div>{card}</body>")
    assert text.count("Sentence") == 8
    menu = "".join(f"<li><a href={k}>Go to {k}</a></li>" for k in range(9))
    text = main_text(f"<body><div class=left><ul>{menu}</ul></div><div class=story>{story(4)}<div class=box><ul>{menu}</ul></div>{story(2, 4)}</div></body>")
    assert text.count("Sentence") == 6 and "Go to" not in text


def test_main_text_keeps_short_parts():
    from rankengine.llm.html_text import main_text

    parts = "<section><p>Short.</p></section><ul><li>Item</ul><blockquote>Quote</blockquote><table><tr><td>Cell</table>"
    want = ["Title", "Short.", "Item", "Quote", "Cell", "End"]
    for page in (
        f"<body><div>{story(3)}{parts}{story(3)}<ol><li>End</ol></div></body>",
        f"<body><div class=head><h1>Title</h1></div><div class=text>{story(3)}{parts}{story(3)}<ol><li>End</ol></div></body>",
        f"<body><div class=text><h1>Title</h1><div class=a>{story(3)}</div>{parts}<div class=b>{story(3)}</div><p>End</div></body>",
        f"<body><h1>Title</h1>{story(3)}{parts}{story(3)}<ul><li>End</ul></body>",
        f"<body><div class=text><p>{'Long words, and so on. ' * 40}</p>{parts}<ul><li>End</ul></div></body>",
    ):
        text = main_text(page)
        assert all(w in text for w in want if w in page)
    page = f"<body><main><h1>Title</h1><p>Lead</p><article>{story(6)}</article></main></body>"
    assert main_text(page).startswith("Title Lead Sentence number 0") and main_text(page).count("Sentence") == 6


def removed(texts, length=50):
    seen, out = {}, {}
    for doc, text, *_ in sorted(texts, key=lambda r: r[0]):
        t = (text or "").encode()
        cover, own = bytearray(len(t)), set()
        for i in range(len(t) - length + 1):
            if t[i : i + length] in seen and seen[t[i : i + length]] < doc:
                cover[i : i + length] = b"\1" * length
            own.add(t[i : i + length])
        for w in own:
            seen.setdefault(w, doc)
        kept = bytes(b for b, c in zip(t, cover) if not c)
        spans = sum(1 for i in range(len(t)) if cover[i] and not (i and cover[i - 1]))
        out[doc] = (len(t), sum(cover), spans, hashlib.sha256(kept).hexdigest())
    return out


def test_repeated_substrings(spark, docs, rows, empty):
    from rankengine.llm.substring_dedup import remove_repeats

    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in remove_repeats(docs).collect()}
    assert got == removed(rows) and sum(x[1] for x in got.values()) > 1000
    assert remove_repeats(empty).collect() == []
    twice = spark.createDataFrame([(1, "q" * 60), (1, "q" * 60), (None, "q" * 60), (None, None)], "doc_id long, text string")
    assert sorted(r.n_removed for r in remove_repeats(twice).collect()) == [0, 0, 0, 0]


def test_repeated_substrings_in_many_batches(spark, docs, rows, monkeypatch):
    from rankengine.llm import substring_dedup

    monkeypatch.setattr(substring_dedup, "BATCH", 40)
    monkeypatch.setattr(substring_dedup, "STRETCH", 16)
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in substring_dedup.remove_repeats(docs, group_bytes=500).collect()}
    assert got == removed(rows)


def test_suffix_levels_merge_geometrically(monkeypatch):
    from rankengine.llm import substring_dedup

    monkeypatch.setattr(substring_dedup, "STRETCH", 7)
    rng = np.random.default_rng(1)
    data = rng.integers(97, 100, 1300).astype(np.uint8)
    levels, least, most = substring_dedup.SuffixLevels(data, 6), {}, 0
    for k in range(40):
        places = rng.permutation(np.arange(30 * k, 30 * k + 30))
        docs = np.sort(rng.integers(10 * k, 10 * k + 10, 30))
        own = [data[p : p + 6].tobytes() for p in places.tolist()]
        for w, d in zip(own, docs.tolist()):
            least[w] = min(least.get(w, d), d)
        assert levels.arrive(places, docs).tolist() == [least[w] for w in own]
        most = max(most, len(levels.levels))
        assert all(a[2] > b[2] for a, b in zip(levels.levels, levels.levels[1:]))
    for level, of, _ in levels.levels:
        windows = levels.windows(level).tolist()
        assert windows == sorted(set(windows)) and of.tolist() == [least[w] for w in windows]
    assert sum(len(x[0]) for x in levels.levels) == len(least) and most <= 8


def test_top_k(spark):
    from rankengine.llm.topk import top_k

    rng = np.random.default_rng(2)
    rows = [(int(k), [float(x) for x in rng.integers(-2, 3, 6) / 4]) for k in rng.permutation(130)]
    rows += [(200, None), (250, [None, 1.0]), (300, [float("nan")] * 6), (350, [float("inf")] * 6), (None, [1.0] * 6), (400, [0.5]), (450, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    for block in (None, 16):
        got = sorted(map(tuple, top_k(df, 5, 50, candidate_block=block).collect()))
        good = {k: [int(np.floor(256 * x)) for x in v] for k, v in rows if k is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)}
        want = []
        for q in good:
            if q % 50 == 0:
                scored = sorted((-sum(a * b for a, b in zip(good[q], v)), k) for k, v in good.items() if k != q)
                want += [(q, n + 1, k, -s) for n, (s, k) in enumerate(scored[:5])]
        assert got == sorted(want)
    assert top_k(df.limit(0)).collect() == []
    one = spark.createDataFrame([(0, [1.0])], "vec_id long, embedding array<float>")
    assert top_k(one).collect() == []


LOWER = str.maketrans({chr(65 + i): chr(97 + i) for i in range(26)})


def near_groups(rows):
    sets = {}
    for doc, text, *_ in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOWER))
        sets[doc] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), find(d)) for d in ids}


def test_near_duplicates(spark, docs, rows, empty):
    from rankengine.llm.jaccard_join import keep_one, near_duplicates

    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(docs).collect()}
    want = near_groups(rows)
    assert got == want
    assert sorted(r.doc_id for r in keep_one(docs).collect()) == sorted(d for d, (_, c) in want.items() if c == d)
    assert near_duplicates(empty).collect() == []


def test_near_duplicates_of_chains_and_small_sets(spark):
    from rankengine.llm.jaccard_join import near_duplicates

    words = [f"w{k}" for k in range(400)]
    rows = [(k, " ".join(words[3 * k : 3 * k + 60])) for k in range(40)]  # neighbours link, far ones don't
    rows += [(100 + k, " ".join(words[:n])) for k, n in enumerate(range(1, 16))]  # one word more each
    rows += [(200, None), (201, " ")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(df).collect()} == near_groups(rows)


def test_near_duplicates_of_split_groups(spark, monkeypatch):
    """Groups and keys that count as large are dealt over cells and joined by broadcast, with the same links."""
    from rankengine.llm import common, components, jaccard_join

    for module, name, value in ((jaccard_join, "GROUP_ROWS", 2), (common, "HOT_ROWS", 1), (components, "HOT_ROWS", 1), (jaccard_join, "CELL", 3)):
        monkeypatch.setattr(module, name, value)
    rng = random.Random(8)
    base, rows = [f"b{k}" for k in range(90)], []
    for k in range(70):  # versions of one text, linked or just not
        own = base[:]
        for _ in range(rng.randrange(1, 5)):
            own[rng.randrange(len(own))] = f"n{rng.randrange(10_000)}"
        rows.append((1000 - 7 * k, " ".join(own)))
    rows += [(2000 + k, " ".join(base[:40] + [f"x{k}y{j}" for j in range(12)])) for k in range(12)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    want = near_groups(rows)
    assert 1 < len({c for _, c in want.values()}) < len(rows)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.near_duplicates(df).collect()} == want


def test_boundary_follows_cost():
    from rankengine.llm.jaccard_join import choose_boundary, subset_sizes

    assert choose_boundary({5: 100}, {5: 1e9}, 75) >= 5 and choose_boundary({5: 100}, {5: 1.0}, 75) == 0
    assert subset_sizes(6, 8, 75) == [5, 6]


def test_toxicity(spark, empty):
    import random

    from rankengine.llm.toxicity import fit, score

    rng = random.Random(1)
    plain, bad = [f"{a}{b}" for a in "lomirasetu" for b in ("ning", "ter", "ly", "dor")], ["idiot", "moron", "scumbag"]
    rows, labels = [], []
    for k in range(400):
        words = [rng.choice(plain) for _ in range(30)]
        if k % 4 == 0:
            words[::10] = [rng.choice(bad) for _ in words[::10]]
        rows.append((k, " ".join(words)))
        labels.append((k, int(k % 4 == 0)))
    rows += [(1000, "what an idi0t and mor0n, idioot moronn"), (1001, None), (1002, "")]
    df, known = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels + labels[:5], "doc_id long, toxic int")
    model = fit(df, known)
    got = {r.doc_id: r for r in score(df, model).collect()}
    held = [k for k in range(400) if zlib.crc32(str(k).encode()) % 5 == 0]
    assert [k for k in range(400) if got[k].held_out] == held
    assert np.mean([got[k].predicted == (k % 4 == 0) for k in held]) > 0.95
    assert got[1000].score > got[1001].score == got[1002].score  # misspellings never seen
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got.values())
    assert score(empty, fit(empty, known)).collect() == []
    assert {r.predicted for r in score(df, fit(df, known.limit(0))).collect()} == {0}


def test_toxicity_of_odd_rows(spark):
    from rankengine.llm.toxicity import SubwordSoftmax, best_cut, fit, score, words_of

    assert words_of("Idi0t m0r0n_x") == ["idi0t", "m0r0n", "x"]
    assert best_cut(np.array([3.0, 2.0, 1.0, 0.0]), np.array([1, 1, 0, 0])) == 1.5
    rows = [(k, "idiot scum" if k % 3 == 0 else "river stone", "x", 1.0) for k in range(60)] + [(None, "idiot scum", "x", 1.0), (3, "idiot scum", "x", 1.0), (500, "stone river " * 100_000, None, None), (501, "idiot scum " * 3, "x", 2.0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, score string, held_out double").repartition(3)
    labels = spark.createDataFrame([(k, int(k % 3 == 0)) for k in range(60)] + [(None, 1), (3, None), (4, 0)], "doc_id long, toxic int")
    model = fit(df, labels)
    assert isinstance(model, SubwordSoftmax) and np.isfinite(model.vectors).all()
    got = [tuple(r) for r in score(df, model).select("doc_id", "predicted", "held_out").collect()]
    assert len(got) == len(rows) and (None, 1, False) in got and sum(r[0] == 3 for r in got) == 2
    assert {p for d, p, _ in got if d is not None and d < 60 and d % 3 == 0} == {1} and (500, 0) in {r[:2] for r in got} and (501, 1) in {r[:2] for r in got}
    kept = score(df, model, keep="own")
    assert kept.columns == [*df.columns, "own"] and kept.count() == len(rows)


def test_toxic_words_spelt_anew_in_each_text():
    import random

    from rankengine.llm.toxicity import Scorer, train

    rng = random.Random(3)
    letters = "abcdefghijklmnopqrstuvwxyz"
    plain = ["".join(rng.choice(["ra", "lo", "mi", "ten", "sed", "un"]) for _ in range(3)) for _ in range(150)]
    texts, labels = [], []
    for k in range(1200):
        words = [rng.choice(plain) for _ in range(40)]
        if k % 4 == 0:
            words[5::12] = [rng.choice(["lorak", "mitug", "sedov"]) + "".join(rng.choice(letters) for _ in range(4)) for _ in words[5::12]]
        texts.append(" ".join(words))
        labels.append(int(k % 4 == 0))
    model = train(texts[:800], labels[:800])
    called = Scorer(model.shares(), model.offset).score(texts[800:]) >= 0.5
    toxic = np.array(labels[800:]) == 1
    assert called[toxic].mean() >= 0.9 and called[~toxic].mean() <= 0.05


def test_toxicity_trains_in_little_memory(monkeypatch):
    import tracemalloc

    from rankengine.llm import toxicity

    r = random.Random(5)
    texts = [" ".join("".join(r.choices("abcdefgh", k=r.randint(6, 12))) for _ in range(150)) for _ in range(300)]
    n = sum(toxicity._n_features(toxicity.words_of(t)).sum() for t in texts)
    tracemalloc.start()
    model = toxicity.train(texts, [k % 2 for k in range(300)], buckets=1 << 18, rounds=2)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 30_000_000 + 16 * n
    # The size of the blocks changes nothing.
    monkeypatch.setattr(toxicity, "BLOCK", 1000)
    monkeypatch.setattr(toxicity, "WORDS", 70)
    again = toxicity.train(texts, [k % 2 for k in range(300)], buckets=1 << 18, rounds=2)
    assert np.array_equal(model.vectors, again.vectors) and np.array_equal(model.bias, again.bias)


def test_held_out_recall_of_toxicity(spark):
    from rankengine.llm.toxicity import fit, score

    folder = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("documents", "labels"))
    rows = score(docs, fit(docs, labels)).where("held_out").join(labels, "doc_id").select("toxic", "predicted").collect()
    toxic = [r.predicted for r in rows if r.toxic]
    clean = [r.predicted for r in rows if not r.toxic]
    assert np.mean(toxic) >= 0.9 and np.mean(clean) <= 0.06


ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def base_spans(text):
    out = [(m.start(), 0, m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [(m.start(), 1, m.end(), "access") for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    return sorted(out + [(m.start(), 2, m.end(), "hex") for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24])


def test_secrets(spark, docs, rows, empty):
    from rankengine.llm.secrets import fit, redact, scan

    model = fit(docs)
    got = {r.doc_id: r for r in scan(docs, model).collect()}
    for doc, text, *_ in rows:
        spans = base_spans(text or "")
        count, r = Counter(s[3] for s in spans), got[doc]
        shown = [f"{n}:{a}:{b}" for a, _, b, n in spans]
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(count[k] for k in ("assign", "access", "hex"))
        assert r.base_sha256 == hashlib.sha256(",".join(shown).encode()).hexdigest()
        assert set(shown) <= set(r.spans.split(",")) | {""}
    texts = {doc: text for doc, text, *_ in rows}
    random_key = next(d for d, t in texts.items() if t and "Zx9+Kq27" in t)
    assert got[random_key].spans == "markov:4:28"
    clean = {r.doc_id: r for r in redact(docs, model).collect()}
    for doc, text in texts.items():
        assert (clean[doc].text == text) == (got[doc].spans == "")
    assert clean[random_key].text == "key [SECRET] end" and clean[random_key].id == "clash"
    plan = scan(docs, model)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)
    assert scan(empty, model).collect() == []


def test_markov_ratio_tells_identifiers_from_keys(spark, docs):
    from rankengine.llm.secrets import fit, scan

    ordinary = ["get_user_account_by_name_index", "AbstractConnectionFactoryBuilder", "MAX_CONNECTION_RESPONSE_SIZE", "-" * 40, "path/to/document/version/index"]
    random = ["q7Zp0XkL2vB9mT4wR8sNcD3f", "8HJ2K-LQ93Z-PP01X-77GHV-Q2", "Ab3dEf9hIjK1mN0pQrS7uVwX5z"]
    df = spark.createDataFrame(list(enumerate(ordinary + random)), "doc_id long, text string")
    got = {r.doc_id: r.spans for r in scan(df, fit(docs)).collect()}
    assert all(got[k] == "" for k in range(len(ordinary))) and all(got[k] for k in range(len(ordinary), len(got)))


def brute_ratio(model, run):
    """The mean log-likelihood ratio of a run, character by character."""
    from rankengine.llm.secrets import _N, ALPHABET

    places = [ALPHABET.find(c) + 1 for c in run]
    return sum(round(model[a * _N + b], 6) for a, b in zip(places, places[1:])) / (len(run) - 1)


def brute_spans(model, text):
    base = base_spans(text)
    added = [(m.start(), 3, m.end(), "markov") for m in re.finditer("[A-Za-z0-9+/_-]{20,}", text) if brute_ratio(model, m[0]) > 0.5]
    return sorted(base + [m for m in added if not any(b[0] < m[2] and m[0] < b[2] for b in base)])


def brute_redacted(spans, text):
    out, at = "", 0
    for start, _, end, _ in spans:
        if start >= at:
            out += text[at:start] + "[SECRET]"
        at = max(at, end)
    return out + text[at:]


def odd_texts():
    rng = random.Random(8)
    letters = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-"
    some = lambda n, of=letters: "".join(rng.choice(of) for _ in range(n))
    texts = [" ".join(rng.choice([some(rng.randrange(1, 60)), "token=" + some(rng.randrange(1, 40)), some(rng.randrange(20, 40), "0123456789abcdef"), "AKIA" + some(rng.randrange(10, 20), "ABCDEF0123"), "😀é", "=" * 3, "get_user_account_by_name"]) for _ in range(rng.randrange(1, 90))) for _ in range(40)]
    texts += ["\n".join(f"{hashlib.md5(str(i).encode()).hexdigest()} secret: abcdef{i:06}" for i in range(5000))]  # many keys
    texts += [some(n) for n in (20, 4095, 4096, 4097, 8193, 300_000)]  # runs around the borders of pieces
    return texts + ["token=" + some(30) + "token=" + some(30), "secret=token=" + some(25) + "/" * 300 + some(30)]


def test_secrets_equal_brute_force_on_many_keys_and_long_runs(spark, docs):
    from rankengine.llm.secrets import fit, redact, scan

    model, texts = fit(docs), odd_texts()
    df = spark.createDataFrame([(k, t, f"s{k}", "kept", 5, None) for k, t in enumerate(texts)], "doc_id long, text string, s_model string, _s_model string, row int, base string").repartition(4)
    began = time.time()
    got = {r.doc_id: r.spans for r in scan(df, model).collect()}
    clean = {r.doc_id: r for r in redact(df, model).collect()}
    assert time.time() - began < 60
    for k, text in enumerate(texts):
        spans = brute_spans(model, text)
        assert got[k] == ",".join(f"{n}:{a}:{b}" for a, _, b, n in spans)
        assert clean[k].text == brute_redacted(spans, text)
        assert (clean[k].s_model, clean[k]._s_model, clean[k].row, clean[k].base) == (f"s{k}", "kept", 5, None)


def test_secrets_of_null_and_repeated_ids(spark, docs):
    from rankengine.llm.secrets import fit, redact, scan

    df = spark.createDataFrame([(None, "token=abcdef1"), (4, None), (4, "token=abcdef1"), (4, "token=abcdef1"), (None, None)], "doc_id long, text string")
    model = fit(docs)
    assert Counter((r.doc_id, r.spans) for r in scan(df, model).collect()) == {(None, "assign:0:13"): 1, (4, ""): 1, (4, "assign:0:13"): 2, (None, ""): 1}
    assert Counter(map(tuple, redact(df, model).collect())) == {(None, "[SECRET]"): 1, (4, None): 1, (4, "[SECRET]"): 2, (None, None): 1}


def copies(rows):
    groups = defaultdict(list)
    for doc, text, *_ in rows:
        groups[re.sub(SPACE, " ", text or "")].append(doc)
    return {d: (min(own), len(own), d == min(own), hashlib.sha256(t.encode()).hexdigest()) for t, own in groups.items() for d in own}


@pytest.mark.parametrize("budget", [48_000_000, 600])
def test_exact_copies(spark, docs, rows, empty, budget):
    from rankengine.llm.exact_dedup import exact_groups

    got = {r.doc_id: tuple(r)[1:] for r in exact_groups(docs, budget=budget, block_chars=2000).collect()}
    assert got == copies(rows)
    assert exact_groups(empty).collect() == []


def test_exact_copies_of_repeated_and_null_ids(spark):
    from rankengine.llm.exact_dedup import deduplicate, exact_groups

    df = spark.createDataFrame([(5, "a b"), (5, "a  b"), (None, "a\tb"), (None, None), (None, ""), (7, "c")], "doc_id long, text string").repartition(3)
    got = sorted(((r.doc_id or -1, r.keep_id or -1, r.group_size, r.kept) for r in exact_groups(df, block_chars=1).collect()))
    assert got == [(-1, -1, 2, False), (-1, -1, 2, True), (-1, 5, 3, False), (5, 5, 3, False), (5, 5, 3, True), (7, 7, 1, True)]
    assert sorted(r.doc_id for r in deduplicate(spark.createDataFrame([(1, "x"), (2, "x "), (3, "x")], "doc_id long, text string")).collect()) == [1, 2]


def test_deduplicate_decides_for_each_row(spark):
    from rankengine.llm.exact_dedup import deduplicate

    rows = [(5, "a", 1), (5, "a", 2), (5, " b", 3), (4, " b", 4), (None, "a", 5), (None, None, 6), (None, "", 7), (9, "c", 8), (None, "c", 9), (6, "d", 10)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _row long").repartition(4)
    out = deduplicate(df)
    got = sorted((r.text or "", r.doc_id) for r in out.collect())
    assert out.columns == df.columns and got == [("", None), (" b", 4), ("a", 5), ("c", 9), ("d", 6)]
    assert {r._row for r in out.collect()} <= {x[2] for x in rows}
    assert deduplicate(df.limit(0)).collect() == []


def test_grace_compares_contents():
    from rankengine.llm.exact_dedup import grace

    rows = [(42, b"one", 0, 0, 3, 1), (42, b"two", 0, 1, 1, 2), (42, b"one", 1, 0, 2, 1), (42 + 16, b"x" * 500, 1, 1, 9, 1)]
    for budget in (10**6, 210):
        assert sorted(grace(rows, budget)) == [(0, 0, 2, 2, False), (0, 1, 1, 2, True), (1, 0, 2, 2, True), (1, 1, 9, 1, True)]


def test_fast_pieces_equal_the_library():
    import random

    from rankengine.llm.words import PieceEncoder

    parts = [" ", "  ", "\n", " \n", "\t", "'s", "'", "'re", "'ll", "a", "Bc", "é", "ß", "12", "!", "!?", "re", "S", "m", "½", "’", "<|endoftext|>", "中", "́"]
    rng = random.Random(1)
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 12))) for _ in range(3000)]
    for name in ("byte_bpe_50k.json", "word_bpe_49k.json"):
        e = PieceEncoder(P.path(name), max_pieces=300)
        ids, counts = e.encode(texts, 9)
        at = 0
        for t, n in zip(texts, counts.tolist()):
            assert ids[at : at + n].tolist() == e.library.encode(t, add_special_tokens=False).ids + [9], t
            at += n


STORY = " ".join(["The river rose, and the people left; nobody knew why."] * 6)
UNDECLARED = f"<html><body><div class='q1'><div class='a'>Home</div><div class='a'>World</div></div><div class='q2'><h1>The flood</h1><p>{STORY}</p><ul><li>one, two</li></ul><p>{STORY}</p></div><div class='q3'><div class='b'>Tokyo 12</div><div class='b'>Paris 9</div></div></body></html>"
CARD = f"<html><body><article><h2>Card</h2><p>Short teaser.</p></article><div class='s'><p>{STORY}</p><p>{STORY}</p></div></body></html>"


def test_path_scores_decide_what_is_the_text(monkeypatch):
    from rankengine.llm import html_text

    assert html_text.main_text(UNDECLARED) == f"The flood {STORY} one, two {STORY}"
    assert html_text.main_text(CARD) == f"{STORY} {STORY}"
    scores = html_text.path_scores
    monkeypatch.setattr(html_text, "path_scores", lambda blocks, radius=2: (dict.fromkeys(scores(blocks)[0], 1.0), scores(blocks)[1]))
    assert "Tokyo" in html_text.main_text(UNDECLARED) and "teaser" in html_text.main_text(CARD)


def test_text_of_pages_without_article_or_main(spark):
    from rankengine.llm import html_text

    pages = [r.html for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select("html").collect()]
    for page in pages:
        plain = re.sub(r"<(/?)(?:article|main)\b[^>]*>", r"<\1div>", page)
        assert html_text.main_text(plain) == html_text.main_text(page)


def test_text_of_odd_rows(spark):
    from rankengine.llm.html_text import extract

    long = "<body><p>" + "word, and more. " * 40_000 + "</p></body>"
    df = spark.createDataFrame([(None, "u", CARD, 1, "x"), (2, None, None, 2, "y"), (2, None, None, 3, "z"), (3, "u", long, 4, "")], "page_id long, url string, html string, n_chars int, text string")
    got = [tuple(r) for r in extract(df).collect()]
    assert len(got) == 4 and got.count((2, None, "", 0)) == 2 and (None, "u", f"{STORY} {STORY}", 2 * len(STORY) + 1) in got
    assert next(r for r in got if r[0] == 3)[3] == 40_000 * 16 - 1
