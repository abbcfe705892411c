"""Each operator on a small hostile table, against brute force."""

import collections
import hashlib
import os
import random
import re
import sys
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from proxscan.llm import decontamination, gif_media, html_mincut, mixing, near_dedup, quality, sharding, substring_dedup, token_records, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, bucket string, key string, run string, node long, word string, w string, at long"
WORDS = [a + b + c for a in "bdfgklm" for b in "aeiou" for c in ("n", "r", "st", "lo")]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(1)
    passage, base = prose(rng, 60), prose(rng, 120)
    texts = [prose(rng, rng.randrange(5, 150)) for _ in range(40)]
    texts += [base, base, base.replace(base.split()[50], "changed", 1), "Zz " + base]
    texts += [prose(rng, 30) + " " + passage + " " + prose(rng, 40), prose(rng, 55) + " " + passage + "x " + prose(rng, 5)]
    texts += ["", "   ", None, "one", "one two three", "é" * 50, "a b " * 6000, "x" * 70_000]
    out = [(k, t, "en" if k % 3 else None, f"src{k % 4}" if k % 5 else None, k, 0.1, "b", "k", "r", 1, "w", "w", 3) for k, t in enumerate(texts)]
    return [*out, (7, *out[7][1:]), (None, "no id here at all", *out[0][2:])]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_sharding(docs, none, rows):
    got = sharding.uniform_shards(docs, 5).collect()
    assert len(got) == len(rows)
    sizes = collections.Counter(r["shard"] for r in got)
    assert max(sizes.values()) - min(sizes.values()) <= 1 and set(sizes) == set(range(5))
    for s in range(5):
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(sizes[s]))
    assert collections.Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in got) == collections.Counter((r[0], len((r[1] or "").encode()) + 8, zlib.crc32((r[1] or "").encode())) for r in rows)
    assert sharding.uniform_shards(none, 5).count() == 0


def test_sharded_rows_are_whole(docs, none, rows):
    twice = docs.unionByName(docs.where("doc_id < 9"))
    got = sharding.sharded_rows(twice, 5)
    assert got.columns == [*docs.columns, "_shard", "_slot"] and sharding.sharded_rows(none, 5).count() == 0
    found = got.collect()
    expected = collections.Counter(tuple(r) for r in [*rows, *(r for r in rows if r[0] is not None and r[0] < 9)])
    assert collections.Counter(tuple(r)[:-2] for r in found) == expected
    assert len({(r["_shard"], r["_slot"]) for r in found}) == len(found)
    slots = [sorted(r["_slot"] for r in found if r["_shard"] == s) for s in range(5)]
    assert all(x == list(range(len(x))) for x in slots) and max(map(len, slots)) - min(map(len, slots)) <= 1


def test_hypergeometric_law(spark):
    from math import comb

    x = spark.range(20_000).select(F.expr(sharding.hypergeometric_sql("60L", "25L", "20L", "rand(3)")).alias("x")).toPandas().x
    expected = [comb(25, k) * comb(35, 20 - k) / comb(60, 20) for k in range(21)]
    assert np.abs(np.bincount(x, minlength=21) / 20_000 - expected).max() < 0.015


def test_matrix_sums(spark):
    n = [17, 0, 5, 100, 33, 8, 1]
    counts = spark.createDataFrame([(k, v) for k, v in enumerate(n) if v], "pid long, n long")
    caps = [41, 41, 41, 41]
    m = {r["pid"]: r["c"] for r in sharding.communication_matrix(counts, caps, len(n)).collect()}
    assert [sum(m[k]) if k in m else 0 for k in range(len(n))] == n and [sum(c[j] for c in m.values()) for j in range(4)] == caps


def test_gif_round_trip(docs, rows):
    rng = random.Random(2)
    for size in (1, 2, 300, 5000, 150_000):
        for data in (bytes(rng.randrange(256) for _ in range(size)), b"\0" * size, bytes(rng.choice(b"ab") for _ in range(size))):
            assert gif_media.lzw_decode(gif_media.lzw_encode(data), 8, size) == data
    got = {r["doc_id"]: r for r in gif_media.text_media(docs).collect()}
    for doc_id, text, *_ in rows[:-1]:
        raw = (text or "").encode()
        raw += bytes(-len(raw) % 64 if raw else 64)
        assert got[doc_id]["payload_sha256"] == hashlib.sha256(raw).hexdigest() and got[doc_id]["tail_crc32"] == zlib.crc32(raw[-64:]) and got[doc_id]["payload_bytes"] == len(raw)
        assert sum(got[doc_id]["histogram"]) == len(raw) and got[doc_id]["duration_ms"] == 100 * got[doc_id]["n_frames"] == 100 * -(-len(raw) // 65536)


def test_broken_gifs_are_rows(spark, none):
    good = gif_media.payload_gif(bytes(range(64)) * 3)
    bad = [good[:-1], good[:40], b"", b"GIF89a", good[:10] + b"\x00" + good[11:]]
    at = 13 + 768 + 8 + 10  # behind the header, the palette, the frame's control block and the image's own head
    bad += [good[:at] + bytes([n]) + good[at + 1 :] for n in (0, 1, 9, 12, 255)]
    bad += [good[:6] + b"\xff\xff\xff\xff" + good[10:], good[: at - 5] + b"\xff\xff\xff\xff" + good[at - 1 :]]
    media = spark.createDataFrame([(k, bytearray(x)) for k, x in enumerate([good, *bad])] + [(None, bytearray(good)), (0, bytearray(good))], "id long, media binary")
    got = gif_media.frames_table(media).collect()
    assert sorted(r["id"] for r in got if r["error"]) == list(range(1, len(bad) + 1))
    whole = [r for r in got if r["error"] is None and r["id"] in (0, None)]
    assert len(whole) == 3 and all(bytes(r["pixels"])[::4] == bytes(range(64)) * 3 and sum(r["histogram"]) == 192 for r in whole)
    assert gif_media.frames_table(media.limit(0)).count() == 0 and gif_media.text_media(none).count() == 0


def test_gif_disposal_and_transparency(spark):
    red, two = np.array([[255, 0, 0], [0, 255, 0]], np.uint8), np.array([[0, 0, 255], [9, 9, 9]], np.uint8)
    frames = [gif_media.Frame(0, 0, 2, 2, red, bytes([0, 1, 1, 0]), 50, 1), gif_media.Frame(0, 0, 2, 1, two, bytes([1, 0]), 30, 2, 1), gif_media.Frame(1, 1, 1, 1, two, bytes([0]), 20, 3)]
    data = gif_media.encode(2, 2, frames, loop=True)
    pictures = [p for _, p in gif_media.canvases(*gif_media.decode(data))]
    assert pictures[0][0, 0].tolist() == [255, 0, 0, 255] and pictures[1][0, 0].tolist() == [255, 0, 0, 255] and pictures[1][0, 1].tolist() == [0, 0, 255, 255]
    assert pictures[2][0, 0].tolist() == [0, 0, 0, 0] and pictures[2][1, 1].tolist() == [0, 0, 255, 255]
    t = gif_media.frames_table(spark.createDataFrame([(1, bytearray(data)), (2, bytearray(b"GIF89a")), (3, None)], "id long, media binary")).collect()
    assert [r["start_ms"] for r in t if r["id"] == 1] == [0, 50, 80] and [r["error"] is not None for r in t if r["id"] == 2] == [True] and len(t) == 4


def test_chunks_and_passages(docs, none, rows):
    table = substring_dedup.gear_table()
    for _, text, *_ in rows:
        raw = np.frombuffer((text or "").encode(), np.uint8)
        doc, start, length = substring_dedup.chunk_group(raw, np.array([0, len(raw)]), table)
        assert int(length.sum()) == len(raw) and (start == np.append(0, np.cumsum(length)[:-1])[: len(start)]).all() and (length <= substring_dedup.LONGEST).all()
    got = substring_dedup.repeated_passages(docs).collect()
    texts = {r[0]: (r[1] or "").encode() for r in rows}
    found = {r["doc_id"] for r in got}
    assert {40, 41, 42, 43, 44, 45} <= found and not found & set(range(40))
    assert not any(r["across"] for r in got if r["doc_id"] in (52, 53))  # "a b a b ..." and "xxx..." repeat in themselves
    for r in got:
        piece = texts[r["doc_id"]][r["first_byte"] : r["first_byte"] + r["n_bytes"]]
        assert len(piece) == r["n_bytes"] and (r["doc_id"] >= min(r["first_doc_ids"]))
    assert substring_dedup.repeated_passages(none).count() == 0


def test_chunks_of_equal_bytes_are_long():
    table = substring_dedup.gear_table()
    for raw in (b"x" * 5000, b"ab" * 2500, b"x" * 30 + b"abc " * 3000):
        _, _, length = substring_dedup.chunk_group(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), table)
        assert int(length.sum()) == len(raw) and len(length) <= 5 + len(raw) / substring_dedup.LONGEST and (length <= substring_dedup.LONGEST).all()
    rng = random.Random(5)
    raw = prose(rng, 20_000).encode()
    ends = np.cumsum(substring_dedup.chunk_group(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), table)[2])
    assert (np.diff(ends)[:-1] > substring_dedup.RADIUS).all()
    moved = raw[:5000] + b"inserted words" + raw[5000:]
    later = np.cumsum(substring_dedup.chunk_group(np.frombuffer(moved, np.uint8), np.array([0, len(moved)]), table)[2])
    lost = set(ends.tolist()) - set(later[later <= 5000].tolist()) - set((later[later > 5000] - 14).tolist())
    assert len(lost) <= 4


def brute_passages(texts):
    """Places of all chunks, those whose bytes occur twice, and their runs, by dictionaries."""
    table, places = substring_dedup.gear_table(), collections.defaultdict(set)
    cut = {}
    for k, t in texts.items():
        raw = (t or "").encode()
        _, start, length = substring_dedup.chunk_group(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), table)
        cut[k] = [(a, raw[a : a + n]) for a, n in zip(start.tolist(), length.tolist())]
        for a, piece in cut[k]:
            places[piece].add((k, a))
    out = set()
    for k, pieces in cut.items():
        raw = (texts[k] or "").encode()
        begins = lambda a, b: sum(raw[x] > 32 and (x == 0 or raw[x - 1] <= 32) for x in range(a, b))
        run, stop = [], None
        for a, piece in [*pieces, (1 << 40, b"")]:
            at = places[piece]
            if run and (stop != a or len(at) < 2):
                if sum(p[2] for p in run) >= substring_dedup.LEAST_WORDS:
                    part = []
                    for x in [*run, None]:
                        if part and (x is None or x[3:5] != part[-1][3:5]):
                            out.add((k, part[0][0], part[-1][1] - part[0][0], sum(p[2] for p in part), len(part), tuple(sorted({p[5] for p in part})), part[0][6], part[0][3]))
                            part = []
                        part.append(x)
                run = []
            if len(at) > 1:
                stop = a + len(piece)
                n = len({d for d, _ in at})
                run.append((a, stop, begins(a, stop), min(at) == (k, a), n > 1, min(at)[0], n > 1))
    return out


def test_passages_by_brute_force(spark):
    rng = random.Random(12)
    shared = [prose(rng, n) for n in (12, 30, 80, 200)]
    texts = {k: " ".join(rng.choice([prose(rng, 25), rng.choice(shared), "é ü ß " * 20]) for _ in range(rng.randrange(1, 9))) for k in range(60)} | {60: None, 61: "", 62: shared[3] * 3}
    docs = spark.createDataFrame([*texts.items(), (5, texts[5]), (None, shared[2])], "doc_id long, text string").repartition(5)
    got = substring_dedup.repeated_passages(docs).collect()
    found = {(r["doc_id"], r["first_byte"], r["n_bytes"], r["n_words"], r["n_chunks"], tuple(r["first_doc_ids"]), r["across"], r["kept"]) for r in got}
    assert found == brute_passages(texts) and len(found) == len(got) > 50


def test_without_repeats(spark):
    rng = random.Random(13)
    shared = prose(rng, 150)
    rows = [(1, "a " + shared + " end of one", 7), (2, "é" * 30 + " " + shared + " " + "ü" * 40, 7), (3, prose(rng, 60), 7), (None, shared, 7), (4, None, 7), (5, (prose(rng, 40) + ". ") * 3, 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, first_byte long")
    left = substring_dedup.without_repeats(docs)
    got = {r["doc_id"]: r["text"] for r in left.collect()}
    assert left.columns == docs.columns and len(got) == 6 and all(got[k] == t for k, t, _ in rows if k in (1, 3, None, 4))
    assert got[2].startswith("é" * 30) and got[2].endswith("ü" * 40) and len(got[2]) < 70 + 300 and len(got[5]) < 0.6 * len(rows[5][1])
    assert substring_dedup.without_repeats(docs.limit(0)).count() == 0


def test_passages_first_elsewhere_are_not_kept(spark):
    rng = random.Random(9)
    shared, rest, tail = prose(rng, 120), prose(rng, 120), prose(rng, 120)
    copy = f"{rest} {shared} {tail}"
    docs = spark.createDataFrame([(3, prose(rng, 50) + " " + shared + " " + prose(rng, 50)), (500, copy), (501, copy)], "doc_id long, text string")
    got = substring_dedup.repeated_passages(docs).collect()
    for r in got:
        assert r["kept"] == (r["first_doc_ids"] == [r["doc_id"]]) and (r["kept"] or r["doc_id"] not in r["first_doc_ids"])
    of = {k: sorted((r["first_byte"], r["n_bytes"], r["kept"]) for r in got if r["doc_id"] == k) for k in (3, 500, 501)}
    assert [k for *_, k in of[3]] == [True] and [k for *_, k in of[500]] == [True, False, True] and not any(k for *_, k in of[501])
    assert sum(n for _, n, _ in of[500]) == sum(n for _, n, _ in of[501]) == len(copy.encode())
    at, n, _ = of[500][1]
    assert len(rest) <= at < len(rest) + 200 and at + n <= len(rest) + 2 + len(shared) and n > len(shared) - 400


def brute_contamination(rows, items):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    wins = {(i, tuple(w[k : k + 13])) for i, t in items for w in [words(t)] for k in range(max(1, len(w) - 12)) if w}
    out = collections.Counter()
    for doc_id, text, *_ in rows:
        w = words(text)
        at = collections.defaultdict(list)
        for k, x in enumerate(w):
            at[x].append(k)
        hit, ids = set(), set()
        for i, win in wins:
            for k in at[win[0]]:
                if tuple(w[k : k + len(win)]) == win:
                    hit |= set(range(k, k + len(win)))
                    ids.add(str(i))
        out[doc_id, len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), 0 < len(hit) and 20 * len(hit) >= len(w)] += 1
    return out


def test_decontamination(spark, docs, none, rows):
    items = [(1, " ".join(rows[3][1].split()[:20])), (2, "ONE"), (3, None), (4, ""), (5, " ".join(rows[44][1].split()[30:60])), (6, "one two three"), (1, "a b a b")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    columns = ("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    got = collections.Counter(tuple(r[c] for c in columns) for r in decontamination.contamination(docs, bench).collect())
    assert got == brute_contamination(rows, items)
    assert decontamination.contamination(none, bench).count() == 0
    assert decontamination.contamination(docs, bench.limit(0)).where("n_hit > 0").count() == 0


def test_clean_rows_that_share_an_id_stay(spark):
    passage = " ".join(f"w{k}" for k in range(20))
    rows = [(5, passage, "a"), (5, " ".join(f"v{k}" for k in range(20)), "b"), (None, passage, "c"), (None, " ".join(f"u{k}" for k in range(20)), "d"), (None, None, "e"), (6, passage + " " + "z " * 400, "f")]
    docs = spark.createDataFrame([*rows, rows[1]], "doc_id long, text string, hit_doc_id string")
    bench = spark.createDataFrame([(1, passage)], "item_id long, text string")
    left = decontamination.without_contaminated(docs, bench)
    assert left.columns == docs.columns and sorted(r[2] for r in left.collect()) == ["b", "b", "d", "e", "f"]


def test_decontamination_without_broadcast(spark, docs, rows, monkeypatch):
    items = [(1, " ".join(rows[3][1].split()[:20])), (2, "ONE"), (5, " ".join(rows[44][1].split()[30:60])), (6, "one two three"), (1, "a b a b")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    monkeypatch.setattr(decontamination, "BROADCAST_BYTES", -1)
    columns = ("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    assert collections.Counter(tuple(r[c] for c in columns) for r in decontamination.contamination(docs, bench).collect()) == brute_contamination(rows, items)


def test_minimum_cut_is_least():
    import itertools

    rng = random.Random(2)
    for _ in range(400):
        n = rng.randrange(1, 9)
        c = [rng.choice([0, 1, -1, 2, -3]) * rng.random() for _ in range(n)]
        e = [(a, b, rng.random(), rng.choice([0, 1, 5]) * rng.random()) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(rng.randrange(14))) if a != b]
        total = lambda x: sum(abs(c[k]) for k in range(n) if c[k] and (c[k] > 0) != x[k]) + sum((x[a] and not x[b]) * w + (x[b] and not x[a]) * v for a, b, w, v in e)
        assert abs(total(html_mincut.minimum_cut(c, e)) - min(map(total, itertools.product([0, 1], repeat=n)))) < 1e-9


LONG_LINE = "The harbour was quiet that morning and nobody expected the boats to come back before noon."
#: Pages, and for each the blocks that are its article.
HAND_BUILT = [
    (f"<body><nav><a href=/>Home</a> <a href=/x>More</a></nav><article><h1>Boats</h1><p>{LONG_LINE}</p><p>Yes</p><ul><li>first</li><li>second</li></ul><p>{LONG_LINE}</p></article><footer>All rights reserved by the publishers of this newspaper since 1920.</footer></body>",
     ["Boats", LONG_LINE, "Yes", "first", "second", LONG_LINE]),
    (f"<div id=wrap><div class=menu-bar><p>Our newest offers for all of the guests who want to stay.</p></div><div class='entry-content'><div><div><p>{LONG_LINE}</p>So it was</div></div><div class=share-box>Tell your friends about this long and wonderful story today.</div></div></div>",
     [LONG_LINE, "So it was"]),
    (f"<body><p>{LONG_LINE}</p><p>{LONG_LINE}</p><p>And then</p><p>{LONG_LINE}</p><div><a href=1>One</a> <a href=2>Two</a></div></body>", [LONG_LINE, LONG_LINE, "And then", LONG_LINE]),
    (f"<main><header><h1>Title of it</h1><p>By somebody on Monday</p></header><section><p>{LONG_LINE}</p><blockquote>Quiet</blockquote></section><section class=comments><article><p>{LONG_LINE}</p></article></section></main>",
     ["Title of it", LONG_LINE, "Quiet"]),
    ("İİİİİİİİİİİİİİİİİİİİ" + f"<SCRIPT>x</ScRiPt><main><p>first {LONG_LINE}</p></main>", ["first " + LONG_LINE]),
]


def test_the_cut_beats_words_alone():
    def f1(found, expected):
        a, b = collections.Counter(found), collections.Counter(expected)
        return 2 * sum((a & b).values()) / (sum(a.values()) + sum(b.values()))

    cut = [f1([t for t, k, _ in html_mincut.labelled(page) if k], want) for page, want in HAND_BUILT]
    alone = [f1([t for t, _, k in html_mincut.labelled(page) if k], want) for page, want in HAND_BUILT]
    assert min(cut[:4]) == 1 and cut[4] >= 0.6 and sum(alone) < 4.2
    for page, want in HAND_BUILT[:4]:
        assert html_mincut.main_text(page) == "\n".join(want)
    assert html_mincut.main_text(HAND_BUILT[4][0]).endswith("first " + LONG_LINE)


def test_html_rows(spark):
    page = f"<main><p>{LONG_LINE}</p></main>"
    rows = [(1, "u", page, "a", 1), (1, "u", page, "a", 1), (None, None, "<MAIN><P>É È ß.</P></MAIN>", None, None), (2, "v", f"<p>{LONG_LINE} " * 4000, "t", 2)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars long")
    got = html_mincut.extracted(pages)
    assert got.columns == ["page_id", "url", "text", "n_chars"]
    assert sorted((r[0] or 0, r[2][:40], r[3]) for r in got.collect()) == [(0, "É È ß.", 6), (1, LONG_LINE[:40], len(LONG_LINE)), (1, LONG_LINE[:40], len(LONG_LINE)), (2, LONG_LINE[:40], 4000 * (len(LONG_LINE) + 1) - 1)]
    assert html_mincut.extracted(pages.limit(0)).count() == 0


def test_html(spark):
    page = """<html><head><title>t</title></head><body><header><h1>Site</h1></header><nav><a href=/>Home</a></nav><div id="cookie-notice">We use cookies. Accept all of them now please.</div>
    <article><h1>Head &amp; line</h1><p>One two three   four
    five. <a href=x>link</a> more.</p><script>var a = "<p>no</p>";</script><p>Be.</p><div class="comments"><p>I liked this article very much, thanks a lot for that.</p></div></article>
    <aside>Other stories you may like to read today.</aside><form>Your mail <input></form><footer>&copy; 2020</footer>"""
    got = {r["page_id"]: r for r in html_mincut.extracted(spark.createDataFrame([(1, "u", page, 5), (2, "u", None, 5), (3, None, "", 5), (4, "u", "<p", 5), (5, "u", "<!-- x", 5)], "page_id long, url string, html string, n_chars int")).collect()}
    assert got[1]["text"] == "Head & line\nOne two three four five. link more.\nBe." and got[1]["n_chars"] == len(got[1]["text"])
    assert all(got[k]["text"] == "" for k in (2, 3, 4, 5))


def test_near_duplicates(spark, docs, none, rows):
    got = near_dedup.near_duplicate_classes(docs).collect()
    classes = {r["doc_id"]: r["class_id"] for r in got}
    assert len(got) == len(rows) and {classes[k] for k in (40, 41, 42, 43)} == {40} and classes[None] is None
    assert all(classes[k] == k for k in range(40)) and classes[44] == 44 and classes[48] == classes[46] == 46
    assert near_dedup.near_duplicate_classes(none).count() == 0
    left = near_dedup.without_near_duplicates(docs)
    assert left.columns == docs.columns and sorted(r["doc_id"] for r in left.collect() if r["doc_id"] is not None) == sorted({c for c in classes.values() if c is not None})


def test_near_duplicates_of_many_short_texts_in_one_batch(spark):
    rng = random.Random(8)
    texts = [prose(rng, rng.randrange(1, 45)) if k % 7 else ("", None)[k % 2] for k in range(2600)]
    for k in range(400):  # near copies of texts before and behind the 1,024th
        words = prose(rng, 40).split()
        texts[3 + 6 * k] = " ".join(words)
        texts.append(" ".join([*words[:-1], "changed"]))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    idf = near_dedup.inverse_frequencies(near_dedup.document_frequencies(docs))
    sets, owners = [], collections.defaultdict(list)
    for k, text in enumerate(texts):
        raw = np.frombuffer((text or "").encode(), np.uint8)
        _, key, weight = near_dedup.shingles(raw, np.array([0, len(raw)]), idf)
        sets.append(dict(zip(key.tolist(), weight.tolist())))
        for x in key.tolist() or ["no words"]:
            owners[x].append(k)
    root = list(range(len(texts)))

    def top(k):
        return k if root[k] == k else top(root[k])

    for a, b in {(a, b) for at in owners.values() for b in at for a in at if a < b}:
        both = sum(min(w, sets[b].get(x, 0)) for x, w in sets[a].items())
        if (texts[a] or "") == (texts[b] or "") or sets[a] and both >= 0.8 * (sum(sets[a].values()) + sum(sets[b].values()) - both):
            root[max(top(a), top(b))] = min(top(a), top(b))
    expected = {k: top(k) for k in range(len(texts))}
    assert sum(expected[2600 + k] == 3 + 6 * k for k in range(400)) > 380
    assert {r["doc_id"]: r["class_id"] for r in near_dedup.near_duplicate_classes(docs).collect()} == expected


def test_samples_agree_like_similarity():
    rng = np.random.default_rng(1)
    key = np.arange(400, dtype=np.uint64)
    a, b = rng.random(400) + 0.5, rng.random(400) + 0.5
    a[300:], b[:60] = 1e-9, 1e-9
    s = [near_dedup.samples(np.zeros(400, int), near_dedup.mix(key), w, 2000)[0] for w in (a, b)]
    assert abs((s[0] == s[1]).mean() - np.minimum(a, b).sum() / np.maximum(a, b).sum()) < 0.04


def _labelled(spark):
    rng, rows, labels = random.Random(4), [], []
    for k in range(600):
        bad, low = k % 7 == 0, k % 5 == 0
        words = prose(rng, 60).split()
        if bad:
            words[rng.randrange(60)] = "vilesnark"
        text = "".join(w + ("*** " if low else ". " if j % 9 == 8 else " ") for j, w in enumerate(words))
        rows.append((k, text))
        labels.append((k, None if k == 11 else int(not low), int(bad), "x"))
    return spark.createDataFrame([*rows, (None, None), (1000, "")], "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int, text string"), rows


def test_classifiers(spark):
    docs, labels, rows = _labelled(spark)
    for scores, parts, held, truth in ((quality.quality_scores, 5, 0, lambda k: k % 5 != 0), (toxicity.toxicity_scores, 4, 2, lambda k: k % 7 == 0)):
        got = {r["doc_id"]: r for r in scores(docs, labels).collect()}
        assert len(got) == len(rows) + 2
        test = [k for k, _ in rows if zlib.crc32(str(k).encode()) % parts == held]
        assert all(got[k]["held_out"] == (k in test) for k, _ in rows) and sum(got[k]["predicted"] == truth(k) for k in test) > 0.95 * len(test)
        assert all(0 <= r["score"] <= 1 for r in got.values())
        assert scores(docs.limit(0), labels).count() == 0 and scores(docs, labels.limit(0)).count() == len(rows) + 2
    hits = toxicity.offending_sentences(docs, labels).collect()
    assert hits and all("vilesnark" in r["text"] for r in hits)
    texts = dict(rows)
    for r in toxicity.toxicity_scores(docs.unionByName(docs.where("doc_id = 7")), labels).collect():
        if r["doc_id"] is None or r["doc_id"] == 1000:
            assert (r["n_sentences"], r["worst_sentence"], r["worst_score"], r["offending"], r["score"]) == (0, None, None, [], 0)
        elif r["predicted"] and r["offending"]:
            found = texts[r["doc_id"]].encode()[r["worst_first"] : r["worst_last"]].decode()
            assert "vilesnark" in found and r["worst_sentence"] in r["offending"] and 0.3 <= r["worst_score"] <= r["score"] + 1e-9
    long = spark.createDataFrame([(1, "good words. " * 60_000 + "vilesnark here. " + "more. " * 9)], "doc_id long, text string")
    assert [r["sentence"] for r in toxicity.offending_sentences(docs.unionByName(long.withColumn("doc_id", F.lit(5000).cast("long"))), labels).where("doc_id = 5000").collect()] == [60_000]
    assert toxicity.without_toxic(docs, labels).where("text LIKE '%vilesnark%'").count() <= 4  # of 86


def test_token_records(spark, docs, none, rows):
    tokenizers, public = pytest.importorskip("tokenizers"), pytest.importorskip("proxscan._tokenizer_assets")
    path = public.path("word_bpe_49k.json")
    whole = tokenizers.Tokenizer.from_file(path)
    encode = token_records.Encoder(path)
    rng = random.Random(3)
    for _ in range(500):
        text = "".join(rng.choice("aZé ñÑİıǅß'sdtm 12٣½ª,.;!́  \x1c\x85\tΣς中😀<|endoftext|>") for _ in range(rng.randrange(30)))
        assert encode(text) == whole.encode(text, add_special_tokens=False).ids
    files = token_records.write_records(docs, path, 3).cache()
    got = sorted(token_records.read_records(files).collect(), key=lambda r: r["start"])
    ids = {r[0]: [*whole.encode(r[1] or "", add_special_tokens=False).ids, 1] for r in rows}
    assert [r["doc_id"] for r in got] == sorted((r[0] for r in rows), key=lambda x: (x is not None, x))
    start = 0
    for r in got:
        assert r["start"] == start and r["n_tokens"] == len(ids[r["doc_id"]]) and r["ids_crc32"] == zlib.crc32(np.array(ids[r["doc_id"]], "<u4").tobytes())
        start += r["n_tokens"]
    one = files.first()["path"]
    entry = token_records.read_index(one)[-1]
    doc_id, found = token_records.read_at(one, int(entry["offset"]))
    assert found.tolist() == ids[doc_id]
    at = one.removeprefix("file://")
    data = bytearray(open(at, "rb").read())
    data[20] ^= 1
    open(at, "wb").write(data)
    with pytest.raises(ValueError):
        token_records.read_at(one, 0)
    assert token_records.token_records(none, path).count() == 0


def test_mixing(docs, none, rows):
    got = mixing.mixed(docs, budget=1500)
    assert got.columns[: len(docs.columns)] == docs.columns
    per = got.groupBy("_domain", "lang", "source").agg(F.sum("_tokens").alias("t"), F.first("_budget").alias("b")).collect()
    assert all(r["t"] <= r["b"] for r in per) and sum(r["b"] for r in per) <= 1500
    assert mixing.mixed(none).count() == 0 and mixing.mixed(docs, budget=0).where("_tokens > 0").count() == 0


def test_budgets_pass_shortages_to_siblings_first(spark):
    leaves = spark.createDataFrame([("domain0", "en", "a", 10), ("domain0", "en", "b", 1000), ("domain0", "de", "c", 1000), ("domain1", "en", "d", 1000)], "domain string, language string, origin string, tokens long")
    b = {r["origin"]: r["budget"] for r in mixing.leaf_budgets(leaves, 700, 1).collect()}
    assert b == {"a": 10, "b": 275, "c": 114, "d": 300}


def test_pipeline_stages(spark, tmp_path):
    sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))))
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near duplicates", "decontamination", "mixing", "sharding"]
    rng = random.Random(6)
    base = prose(rng, 100)
    rows = [(k, prose(rng, 80), "en", f"src{k % 3}", 1) for k in range(60)] + [(60, base, "en", "src0", 1), (61, base + " end", "de", "src1", 1), (62, "start " + prose(rng, 30), "en", "src2", 1)]
    d = str(tmp_path)
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, rows[62][1])], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    out = corpus_pipeline.run(spark, d).collect()
    kept = {r["doc_id"] for r in out}
    assert 61 not in kept and 62 not in kept and len(kept) > 30


def test_pipeline_ends_with_whole_rows(spark, docs):
    import corpus_pipeline

    out = corpus_pipeline.STAGES[-1][1](spark, docs, "")
    assert out.columns == [*docs.columns, "_shard", "_slot"]
    assert collections.Counter(tuple(r)[:-2] for r in out.collect()) == collections.Counter(map(tuple, docs.collect()))
