"""Operators for training text against plain versions, on small data with every odd case."""

import collections
import random
import re
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from slotshare.llm import class_model, components, decontamination, html_text, jaccard_join, language_id, licences, nearest, packing, quality, queries, token_store, tokens, wordblocks, workspace

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def words(text):
    return WORD.findall((text or "").translate(LOWER))


def shingles(text):
    w = words(text)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())


def prose(rng, n, vocabulary=400):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in each column, empty and blank texts, a long text, repeated rows and ids."""
    rng = random.Random(3)
    base = prose(rng, 120)
    rows = [(1, base), (2, base), (2, base), (3, base + " one more"), (4, ""), (5, None), (6, " \n\t"), (7, "short text"), (8, "Short TEXT"), (None, base), (9, prose(rng, 60_000)), (10, "é à ñ ü 漢字 😀"), (11, prose(rng, 80))]
    return spark.createDataFrame([(i, t, "en" if i != 7 else None, "src" if i != 8 else None, None) for i, t in rows], DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def near_copies(seed, groups=6, members=14):
    rng = random.Random(seed)
    rows, passage = [], prose(rng, 55)
    for _ in range(groups):
        base = prose(rng, rng.randrange(30, 300), 5000).split()
        for _ in range(members):
            w = list(base)
            for _ in range(rng.randrange(0, max(2, len(w) // 40))):
                w[rng.randrange(len(w))] = f"x{rng.randrange(10**6)}"
            rows.append(" ".join(w) + (" " + passage if rng.random() < 0.4 else ""))
    return [(i, t) for i, t in enumerate(rows)]


def brute_components(rows):
    sets = {i: shingles(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("short, levels", [(16, 3), (2, 3), (2, 1), (2, 0)])
def test_jaccard_components(spark, short, levels, monkeypatch):
    for name, value in (("SHORT_RUN", short), ("SHORT_LATER", short), ("LEVELS", levels)):
        monkeypatch.setattr(jaccard_join, name, value)
    rows = near_copies(1)
    got = jaccard_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_components(rows)


def test_jaccard_components_odd(spark, odd, none):
    got = collections.Counter(tuple(r) for r in jaccard_join.jaccard_components(odd).collect())
    assert got[(1, 116, 1)] == 1 and got[(2, 116, 1)] == 2 and got[(3, 118, 1)] == 1
    assert got[(4, 0, 4)] == got[(5, 0, 5)] == got[(6, 0, 6)] == 1 and got[(7, 1, 7)] == 1 and got[(8, 1, 7)] == 1
    assert got[(None, 116, None)] == 1 and sum(got.values()) == odd.count()
    assert jaccard_join.jaccard_components(none).count() == 0


def test_jaccard_ids_with_several_texts(spark):
    """The largest text stands for an id; equal rows are one."""
    rng = random.Random(31)
    rows = near_copies(5, 3, 8)
    twice = [(i, t) for i, t in rows] + [(i, t) for i, t in rows[::2]] + [(i, " ".join(t.split()[:9])) for i, t in rows[::3]]
    longest = {}
    for i, t in twice:
        longest[i] = max(longest.get(i, ""), t, key=lambda x: len(shingles(x)))
    want = brute_components(list(longest.items()))
    rng.shuffle(twice)
    got = jaccard_join.jaccard_components(spark.createDataFrame(twice, "doc_id long, text string").repartition(3)).collect()
    assert len(got) == len(twice) and all(r.component_id == want[r.doc_id][1] for r in got)
    assert collections.Counter((r.doc_id, r.n_shingles) for r in got) == collections.Counter((i, len(shingles(t))) for i, t in twice)


def test_salted_runs(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "HOT_RUN", 5)
    rows = near_copies(2)
    got = jaccard_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_components(rows)


def test_difference_prefixes_meet():
    """Sets that link, of which at most one links with the pivot, share a shingle of their prefixes, and
    the one of the smaller difference has it in its core."""
    rng = np.random.default_rng(9)
    frequency = rng.integers(0, 50, jaccard_join.BUCKETS).astype(np.int32)
    words, met = rng.integers(0, 1 << 63, 400, dtype=np.uint64), 0
    linked = lambda a, b: 100 * len(np.intersect1d(a, b)) >= 75 * len(np.union1d(a, b))
    for _ in range(150):
        pivot = np.unique(rng.choice(words, rng.integers(20, 60), replace=False))
        sets = [pivot]
        for _ in range(12):
            of = sets[rng.integers(len(sets))]
            sets.append(np.unique(np.concatenate([rng.permutation(of)[: len(of) - rng.integers(0, len(of) // 5)], rng.choice(words, rng.integers(0, len(of) // 5))])))
        top = max(map(len, sets))
        found = [jaccard_join.difference_prefix(x, pivot, linked(x, pivot), 75, frequency, 13, top) for x in sets]
        for i, x in enumerate(sets):
            for k, y in enumerate(sets[:i]):
                if linked(x, y) and not (linked(x, pivot) and linked(y, pivot)):
                    small, large = sorted((found[i], found[k]), key=lambda f: f[0])
                    assert len(np.intersect1d(small[2][: small[1]], large[2]))
                    met += 1
    assert met > 100


@pytest.mark.parametrize("most", [6, 4096])
def test_jaccard_shared_passages(spark, monkeypatch, most):
    """Texts that are little but lines many others have too: their pairs are not made run by run and level
    by level, but counted once a group; groups too large for a task still go by levels."""
    monkeypatch.setattr(jaccard_join, "GROUP_SETS", most)
    monkeypatch.setattr(jaccard_join, "SHORT_RUN", 4)
    rng = random.Random(8)
    lines = [" ".join(f"w{rng.randrange(10**9)}" for _ in range(10)) for _ in range(14)]
    rows = [(i, " ".join(lines[k] for k in sorted(rng.sample(range(14), rng.choice([6, 7, 8, 9]))))) for i in range(200)]
    seen = []
    monkeypatch.setattr(jaccard_join, "written", lambda frame, name: (out := workspace.written(frame, name), seen.append((name, out[0].count())))[0])
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = brute_components(rows)
    assert got == want and len(rows) > len({c for _, c in want.values()}) > 1
    tried = [n for name, n in seen if name == "pairs"]
    assert len(tried) == 1 or most < len(rows), seen


def test_group_links():
    """Links from differences join the same sets as links of all pairs, whatever the pivot."""
    rng = np.random.default_rng(12)
    for size in (1, 2, 40, 90):
        core = np.arange(60, dtype=np.uint64)
        sets = [np.union1d(core[rng.random(60) < rng.choice([0.8, 0.97])], rng.integers(100, 10**6, rng.integers(0, 16)).astype(np.uint64)) for _ in range(size)]
        for pivot in (sets[0], core, np.zeros(0, np.uint64)):
            comp = rng.integers(0, size, size) if size == 40 else np.arange(size)
            parts = [np.setxor1d(x, pivot) for x in sets]
            begin = np.cumsum([0, *map(len, parts)])
            links = jaccard_join.group_links(np.array([len(x) for x in sets]), comp, np.concatenate(parts), begin, 75)
            both = [[len(np.intersect1d(x, y)) for y in sets] for x in sets]
            right = [(i, j) for i in range(size) for j in range(i) if 100 * both[i][j] >= 75 * (len(sets[i]) + len(sets[j]) - both[i][j])]
            assert all((max(p), min(p)) in right for p in links) and len(links) < size

            def joined(pairs):
                known = comp.copy()
                for i, j in pairs:
                    known[known == known[i]] = known[j]
                return {tuple(np.flatnonzero(known == c)) for c in known}

            assert joined(links) == joined(right)


def test_jaccard_work_follows_rows(spark, monkeypatch):
    """One large family of near copies and one passage in many texts: five times the rows make far fewer
    than the 25 times as many pairs of all sets with a common shingle."""
    from slotshare.llm import workspace as space

    def compared(n):
        rng = random.Random(n)
        base, passage = prose(rng, 150, 5000).split(), prose(rng, 60, 5000)
        rows = []
        for i in range(n):
            w = list(base) if i % 2 else prose(rng, 90, 5000).split()
            for _ in range(rng.randrange(1, 7)):
                w[rng.randrange(len(w))] = f"x{rng.randrange(10**6)}"
            rows.append((i, " ".join(w) + ("" if i % 2 else " " + passage)))
        seen = []
        monkeypatch.setattr(jaccard_join, "written", lambda frame, name: (out := space.written(frame, name), seen.append((name, out[0].count())))[0])
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
        if n <= 200:
            assert got == brute_components(rows)
        return sum(c for name, c in seen if name in ("pairs", "compared"))

    few, many = compared(200), compared(1000)
    assert many <= 12 * few


def test_suffix_bound_is_lower_bound():
    rng = np.random.default_rng(0)
    for _ in range(300):
        a, b = (np.unique(rng.integers(0, 60, rng.integers(0, 40)).astype(np.uint64)) for _ in "ab")
        assert jaccard_join.suffix_bound(a, b) <= len(np.setxor1d(a, b))


@pytest.mark.parametrize("few", [0, 10**6])
def test_components(spark, few):
    rng = random.Random(4)
    links = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100, 101 + i) for i in range(20)] + [(200 + i, 201 + i) for i in range(12)]
    got = {r.node: r.comp for r in components.connected(spark.createDataFrame(links, "a long, b long"), few=few).collect()}
    root = {x: x for pair in links for x in pair if pair[0] != pair[1]}
    for _ in range(100):
        for a, b in links:
            if a != b:
                root[a] = root[b] = min(root[a], root[b])
    assert got == root


def test_words_and_shingles():
    texts = ["A b  C d\te F", None, "", "x", "Ünï çode here a b c d"]
    at = 0
    for piece in wordblocks.text_slices(pa.array(texts, pa.string()), 8):
        w = wordblocks.words_of(piece)
        for i in range(piece.rows):
            assert [w.text(k).decode() for k in range(w.first[i], w.first[i + 1])] == words(texts[at])
            at += 1
    assert at == len(texts)
    piece = next(wordblocks.text_slices(pa.array(["a b c d e f", "a b c d e", "a b"])))
    h, begin = wordblocks.shingles_of(wordblocks.words_of(piece))
    assert begin.tolist() == [0, 2, 3, 4] and h[0] == h[2] and len(set(h.tolist())) == 3


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.default_vocabulary())


def ids_of(library, text, end):
    return library.encode(text or "", add_special_tokens=False).ids + [end]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


TRICKY = ["don't CAN'T 'S it's x'", "ÉCOLE ǅ İstanbul ΑΣ", "12,345.67 <|endoftext|>foo<|startoftext|>", "…—. a… (b)(c)", "", None, "\x1cy z\x85w ½ ﬁ", "é é. Ñ? ñ!", "a." * 50]


def test_word_dictionary_equals_library(library):
    coder = tokens.WordTokenizer(tokens.default_vocabulary())
    for limit in (10**6, 5):
        tokens.DICTIONARY_WORDS = limit
        got = [ids[o[i] : o[i + 1]].tolist() for _, ids, o in coder.encode(pa.array(TRICKY * 2, pa.string()), 7) for i in range(len(o) - 1)]
        assert got == [ids_of(library, t, 7) for t in TRICKY * 2]
    tokens.DICTIONARY_WORDS = 1_500_000


def test_elias_fano():
    rng = np.random.default_rng(1)
    for n, top in ((1, 1), (5, 5), (300, 10**6), (1000, 1100), (200, 199)):
        values = np.sort(rng.integers(0, top + 1, n))
        code = token_store.EliasFano.of(values)
        assert code.selected(np.arange(n)).tolist() == values.tolist() and [code.select(i) for i in range(n)] == values.tolist()
        some = rng.integers(0, n, 50)
        again, stop = token_store.EliasFano.read(b"xyz" + code.tobytes(), 3)
        assert again.selected(some).tolist() == values[some].tolist() and stop == 3 + len(code.tobytes())
        bits = 8 * (len(code.low) + len(code.high) + code.samples.nbytes)
        assert bits <= n * (3 + np.log2(max(2, (top + 1) / n))) + 64


def test_shard_reads_single_documents():
    rng = np.random.default_rng(8)
    for names in ([None, None, -5, -5, 7, 2**60], list(range(100, 900, 3)), [None], [3], []):
        sizes = rng.integers(1, 40, len(names))
        ids = rng.integers(0, 60_000, int(sizes.sum()))
        payload = token_store.shard_bytes(np.cumsum(sizes), names, ids, 2)
        shard = token_store.read_shard(payload)
        for i, name in enumerate(names):
            start, stop = (int(x[0]) for x in shard.bounds(np.array([i])))
            assert shard.ids[start:stop].tolist() == ids[sizes[:i].sum() : sizes[: i + 1].sum()].tolist()
            assert shard.doc_ids(np.array([i])).tolist() == [name]
        if len(names) > 100:  # near-minimal: under two bytes a document for both codes
            assert len(payload) - 2 * len(ids) < 2 * len(names) + 150


def test_token_store_of_far_ids(spark):
    ids = [None, -(2**63), -(2**63) + 1, -7, 0, 5, 2**62, 2**63 - 1, 2**63 - 1]
    frame = spark.createDataFrame([(i, f"text {k} here", "x", 1) for k, i in enumerate(ids)], "doc_id long, text string, ids string, `x.y` long")
    target = workspace.work_path(spark, "store")
    token_store.write_store(frame, target)
    rows = token_store.read_store(spark, target).orderBy("start").collect()
    assert [r.doc_id for r in rows] == ids and [r.start for r in rows] == np.cumsum([0, *(r.n_tokens for r in rows)])[:-1].tolist()


def test_token_store(spark, odd, none, library):
    target = workspace.work_path(spark, "store")
    token_store.write_store(odd.repartition(3), target)
    rows = sorted(token_store.read_store(spark, target).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in rows if r.doc_id is not None] == sorted(r.doc_id for r in odd.collect() if r.doc_id is not None)
    texts, at = {r.doc_id: r.text for r in odd.collect()}, 0
    for r in rows:
        want = ids_of(library, texts[r.doc_id], 2)
        assert (r.start, r.n_tokens, np.frombuffer(r.ids, "<u4").tolist()) == (at, len(want), want)
        at += len(want)
    target = workspace.work_path(spark, "store")
    token_store.write_store(none, target)
    assert token_store.read_store(spark, target).count() == 0


def test_packing(spark, odd, none, library):
    rows = packing.pack_documents(odd).toPandas()
    texts = {r.doc_id: r.text for r in odd.collect()}
    for key, part in rows[rows.doc_id.notna() & (rows.doc_id != 2)].groupby("doc_id"):
        part = part.sort_values("start")
        assert [x for blob in part.ids for x in np.frombuffer(blob, "<u4")] == ids_of(library, texts[int(key)], 1)
        assert (part.start == part.length.cumsum() - part.length).all() and (part.doc_tokens == part.length.sum()).all()
    packed = rows.sort_values(["sequence_id", "offset"])
    assert (packed.groupby("sequence_id").length.cumsum() - packed.length == packed.offset).all()
    sums = packed.groupby("sequence_id").length.sum()
    assert all(n == 2048 or n & (n - 1) == 0 for n in sums) and sums.max() <= 2048
    assert packing.pack_documents(none).count() == 0


def test_pack_balances_cost():
    rng = np.random.default_rng(2)
    lengths = rng.integers(1, 3000, 400)
    pieces = packing.pack(lengths)
    assert sum(p[2] for p in pieces) == lengths.sum()
    cost = collections.Counter()
    for _, _, n, seq, _ in pieces:
        cost[seq] += packing.LINEAR * n + packing.QUADRATIC * n * n
    whole = {seq for _, _, n, seq, _ in pieces if n == 2048}
    mixed = [c for seq, c in cost.items() if seq not in whole and c > 2048]
    assert max(mixed) < 1.6 * min(mixed)


def test_decontamination_equals_brute_force(spark):
    rng = random.Random(6)
    items = [(i, prose(rng, rng.randrange(8, 50), 3000)) for i in range(12)] + [(90, "too short"), (91, None), (92, ""), (93, "W12"), (None, prose(rng, 9, 3000))]
    rows = []
    for i in range(60):
        w = prose(rng, rng.randrange(0, 150), 3000).split()
        if i % 3 == 0:
            leak = items[rng.randrange(12)][1].split()
            for _ in range(rng.randrange(0, 3)):
                leak[rng.randrange(len(leak))] = "edited"
            at = rng.randrange(len(w) + 1)
            w[at:at] = [x.upper() + "," for x in leak]
        rows.append((i, " ".join(w)))
    rows += [(100, None), (101, ""), (102, items[0][1]), (102, items[0][1]), (103, "this is Too, short."), (None, items[3][1] + " " + items[-1][1]), (104, f"{prose(rng, 30_000, 3000)} {items[4][1]} {prose(rng, 30_000, 3000)}")]
    clean = lambda t: [x.strip(",.") for x in words(t)]
    bag = lambda w: collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    want = collections.Counter()
    for doc, text in rows:
        w = clean(text)
        for item, t in items:
            v = clean(t)
            n = min(len(v), len(w))
            if v and len(v) < 5:  # the whole sequence, somewhere
                want[(doc, item, 1.0)] += any(w[k : k + len(v)] == v for k in range(len(w)))
            if len(v) < 5 or n < 5:
                continue
            b = bag(v)
            best = max((sum((bag(w[s : s + n]) & b).values()) / sum((bag(w[s : s + n]) | b).values()) for s in range(len(w) - n + 1)), default=0)
            if best >= 0.75:
                want[(doc, item, round(best, 9))] += 1
    docs, asked = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    for block in (20_000, 4):
        found = collections.Counter((r.doc_id, r.item_id, round(r.similarity, 9)) for r in decontamination.contaminated(docs, asked, block_items=block).collect())
        assert found == +want
        # rows are judged by themselves, whatever their ids; other columns stay
        wide = docs.selectExpr("doc_id", "text", "'a' AS kept", "1 AS `x.y`")
        left = decontamination.clean(wide, asked, block_items=block)
        guilty = {k[0] for k, n in want.items() if n}
        assert left.columns == wide.columns and sorted(r.doc_id for r in left.collect()) == sorted(d for d, _ in rows if d not in guilty)
    assert decontamination.clean(wide.limit(0), asked).count() == 0 and decontamination.clean(wide, asked.limit(0)).count() == len(rows)
    assert len(want) > 10 and decontamination.contaminated(docs.limit(0), asked).count() == 0 and decontamination.contaminated(docs, asked.limit(0)).count() == 0


def test_blocks_find_all_within_radius():
    rng = np.random.default_rng(3)
    prints = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    of = decontamination.LengthClass(1, 5, list(range(40)), prints, decontamination.block_tables(prints), [])
    windows = prints[rng.integers(0, 40, 200)] ^ (rng.integers(0, 1 << 63, 200, dtype=np.uint64) & rng.integers(0, 1 << 63, 200, dtype=np.uint64))
    got = set(zip(*(x.tolist() for x in decontamination.near_pairs(windows, of)), strict=True))
    for radius in range(65):
        assert sum(decontamination.tolerances(radius)) + decontamination.BLOCKS == radius + 1
    near = np.bitwise_count(windows[:, None] ^ prints[None, :]) <= decontamination.RADIUS
    assert got == set(zip(*(x.tolist() for x in np.nonzero(near)), strict=True))


PAGE = """<!DOCTYPE html><html><head><title>T</title><script>var a = "</p>";</script></head><body><header>Site</header><div id="menu"><a href="/">Home</a></div>
<article><h1>Head&amp;line</h1><p>One  two<br>three &eacute;<p>Four <b>f</b>ive</p><div class="ad">Buy</div><ul><li>x<li>y</ul><form><p>mail</p></form><p>End.</p>
<section class="comments"><p>Nice</p></section></article><!-- <p>no</p> --><aside>side</aside><footer>c</footer></body></html>"""


def test_html():
    assert html_text.main_text(PAGE) == "Head&line\n\nOne two three é\n\nFour five\n\nx\n\ny\n\nEnd."
    body = "words of the article go on and on here "
    free = f"<div><a href=x>Home</a></div><div><p>{body * 4}</p><p>{body}</p></div><div class='sidebar'><p>{body}</p></div><div>ok</div>"
    assert html_text.main_text(free) == (body * 4).strip() + "\n\n" + body.strip()
    assert html_text.main_text(None) == html_text.main_text("") == html_text.main_text("<p></p>") == ""
    for broken in ("<", "<p", "a < b", "<div><div><div>", "</p></div>", "<!--", "&#x110000;&bad;", "<a href='x>y"):
        html_text.main_text(broken)


def test_html_windows_decide_beside_articles():
    body = "words of the article go on and on here "
    gap = "<nav>menu</nav>"
    teaser = f"<div><p>{body * 4}</p><p>{body}</p></div>{gap}<article><p>More</p></article>"
    assert html_text.main_text(teaser) == (body * 4).strip() + "\n\n" + body.strip()
    links = f"<main><ul><li><a href=a>{body * 3}</a></ul>{gap}<article><p>{body * 4}</p>{gap}<p>End.</p></article></main>"
    assert html_text.main_text(links) == (body * 4).strip() + "\n\nEnd."


def test_html_odd_markup():
    body = "words of the article go on and on here "
    # quotes only matter after an equals sign
    assert html_text.main_text(f'<article><p title=it"s>tail text</p><p data-x="a > b" title=\'c > d\'>{body}</p></article>') == "tail text\n\n" + body.strip()
    # a word of a paragraph's class may say what it is about, that of a container names a part of the page
    assert html_text.main_text(f'<article><p>{body * 3}</p><p class="search">We search for truth</p><div class="search">Find</div><p class="advert">Buy</p></article>') == (body * 3).strip() + "\n\nWe search for truth"
    assert html_text.main_text("<div>Loading...</div>") == "" and html_text.main_text("<div><p>A short story.</p></div>") == "A short story."
    assert html_text.main_text("<article>Two words</article><div>ok</div>") == "Two words"
    deep = "<div>" * 5000 + f"<p>{body * 4}</p>"
    assert html_text.main_text(deep) == (body * 4).strip() and html_text.main_text("<p " + 'a="' * 20_000) == ""


def plain_regions(sizes, window, surge):
    """The same line by line: a line is kept if a run of windows with text that holds a surge covers it or
    joins it."""
    n = len(sizes)
    sums = [sum(sizes[i : i + window]) for i in range(n)]
    kept = set()
    for i in range(n):
        if sums[i] < surge:
            continue
        end = i
        while end < n and sums[end]:
            end += 1
        begin = i
        while begin > 0 and any(sizes[max(0, begin - window + 1) : begin]):
            begin -= 1
        held = [k for k in range(begin, end) if sizes[k]]
        if held:
            kept.update(range(held[0], held[-1] + 1))
    return {k for k in kept if sizes[k]}


def test_html_windows_equal_plain_version():
    rng = random.Random(21)
    for _ in range(400):
        sizes = [rng.choice([0, 0, 0, 5, 20, 60, 200]) for _ in range(rng.randrange(0, 40))]
        for window, surge in ((3, 80), (2, 50), (4, 200)):
            got = {i for begin, end in html_text.text_regions(sizes, window, surge) for i in range(begin, end) if sizes[i]}
            assert got == plain_regions(sizes, window, surge)


def test_html_table(spark):
    rows = [(1, "u", PAGE), (1, "u", PAGE), (None, None, None), (2, "v", "")]
    out = html_text.extract(spark.createDataFrame([(*r, "old") for r in rows], "page_id long, url string, html string, main_text string")).collect()
    wide = spark.createDataFrame([(1, PAGE * 300, 5, "b")], "page_id long, html string, kept long, `x.y` string")
    assert [(r.kept, r["x.y"], r.main_chars) for r in html_text.extract(wide).collect()] == [(5, "b", len(html_text.main_text(PAGE * 300)))] and html_text.extract(wide.limit(0)).count() == 0
    assert collections.Counter((r.page_id, r.main_chars) for r in out) == {(1, len(html_text.main_text(PAGE))): 2, (None, 0): 1, (2, 0): 1}


def test_nearest(spark):
    rng = np.random.default_rng(4)
    vectors = rng.standard_normal((400, 24))
    vectors[50] = vectors[51] = vectors[52]
    rows = [(i, v.tolist()) for i, v in enumerate(vectors)] + [(900, None), (901, [0.0] * 24), (902, [float("nan")] * 24), (903, [1.0] * 3), (904, [None] * 24)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    v = np.array([np.float32(x) for x in vectors], dtype=np.float64)
    for block in (4096, 7):
        got = nearest.nearest(frame, frame.where("vec_id % 10 = 0 or vec_id = 51"), query_block=block).toPandas()
        hits = 0
        for q, part in got.groupby("query_id"):
            d = np.sqrt(((v - v[q]) ** 2).sum(1))
            d[q] = np.inf
            want = np.lexsort((np.arange(400), d))[:10]
            part = part.sort_values("rank")
            assert part["rank"].tolist() == list(range(1, 11)) and np.allclose(part.score, d[part.vec_id])
            assert (np.diff(part.score) >= 0).all()
            hits += len(set(want) & set(part.vec_id))
        assert got.query_id.nunique() == 41 and hits >= 0.97 * 410
    # other lengths are searches of their own
    mixed = spark.createDataFrame([(i, [float(i + 1)] * (2 + i % 2), "x") for i in range(12)], "vec_id long, embedding array<float>, rank string")
    got = nearest.nearest(mixed, mixed).toPandas()
    assert len(got) == 60 and (got.query_id % 2 == got.vec_id % 2).all()
    few = frame.where("vec_id < 4")
    assert nearest.nearest(few, few).count() == 12 and nearest.nearest(few.limit(0), few).count() == 0


def test_recall_on_given_vectors(spark, folder):
    got = queries.op3_one_bit_nearest(spark, folder).toPandas()
    table = spark.read.parquet(f"{folder}/embeddings.parquet").toPandas()
    v, ids = np.array(table.embedding.tolist(), dtype=float), table.vec_id.to_numpy()
    hits = 0
    for q, part in got.groupby("query_id"):
        d = np.sqrt(((v - v[ids == q]) ** 2).sum(1))
        d[ids == q] = np.inf
        hits += len(set(ids[np.lexsort((ids, d))[:10]]) & set(part.vec_id))
    assert hits >= 0.95 * len(got)


def test_quality(spark, folder):
    got = queries.op4_pairwise_quality(spark, folder).toPandas()
    labels = spark.read.parquet(f"{folder}/labels.parquet").toPandas()
    assert got.score.between(0, 1).all() and (got.predicted == (got.score >= 0.5)).all()
    assert all(h == (zlib.crc32(str(i).encode()) % 3 == 1) for i, h in zip(got.doc_id, got.held_out, strict=True))
    held = got[got.held_out].merge(labels, on="doc_id")
    assert (held.predicted == held.quality).mean() >= 0.9


def test_quality_odd(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (1, 0), (9, 0), (None, 1), (4, None)], "doc_id long, quality int")
    model = quality.learn(odd, labels)
    assert quality.scored(odd, model).where("_quality_score between 0 and 1").count() == odd.count()
    assert quality.scored(odd, quality.learn(odd, labels.limit(0))).where("_quality_score <> 0.5").count() == 0
    assert quality.scored(none, model).count() == 0


def test_pairwise_fit_orders():
    rng = np.random.default_rng(5)
    x = rng.standard_normal((400, 3))
    better = x[:, 0] + 0.2 * rng.standard_normal(400) > 0.5
    model = quality.fit(x, better, pairs=5000)
    assert ((model.score(x) >= 0.5) == better).mean() > 0.9
    assert abs((model.score(x) < 0.5).mean() - (~better).mean()) < 0.02


def test_language(spark, folder, odd, none):
    got = queries.op6_bayesian_language_id(spark, folder).toPandas()
    assert (got.text_language == got.declared).mean() > 0.98 and got.accepted.mean() > 0.98
    found = language_id.identify(odd, declared=F.col("lang"), host=F.col("source"))
    assert found.count() == odd.count() and found.columns == [*odd.columns, "_language"]
    assert language_id.identify(none, declared=F.col("lang")).count() == 0


def test_language_evidence_weighs(spark):
    en, fr = "the cat and the dog are in the house", "le chat et le chien sont dans la maison"
    rows = [(i, en, "en", "a.org") for i in range(30)] + [(100 + i, fr, "fr", "b.fr") for i in range(30)] + [(200, en, "fr", "a.org"), (201, None, None, "b.fr"), (202, "", "en", None), (203, None, None, "new.fr")]
    frame = spark.createDataFrame(rows, "id long, text string, lang string, host string")
    got = {r.id: r for r in language_id.identify(frame, declared=F.col("lang"), host=F.col("host"), suffix=language_id.suffix_of(F.col("host"))).select("id", "_language.*", language_id.accepted().alias("ok")).collect()}
    assert got[200].language == "en" and not got[200].ok and got[0].ok
    assert got[201].language == "fr" and got[202].language == "en" and got[203].language == "fr" and got[201].text_language is None


def test_class_model(spark, folder):
    got = queries.op7_class_language_model(spark, folder).toPandas().set_index("doc_id")
    docs = spark.read.parquet(f"{folder}/documents.parquet").toPandas()
    held = {i: zlib.crc32(str(i).encode()) % 10 == 0 for i in docs.doc_id}
    counts = collections.Counter()
    for i, t in zip(docs.doc_id, docs.text, strict=True):
        if not held[i]:
            counts.update(words(t))
            counts["\0end"] += 1
    total, v = sum(counts.values()), len(counts)
    for i, t in zip(docs.doc_id, docs.text, strict=True):
        w = [*words(t), "\0end"]
        base = sum(np.log10((counts[x] + 0.1) / (total + 0.1 * (v + 1))) for x in w)
        r = got.loc[i]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[i], len(w), sum(x in counts for x in w), total)
        assert abs(r.base_score - base) < 1e-6 * max(1, abs(base))
    test = got[got.held_out]
    assert test.score.sum() > test.base_score.sum()


def test_class_model_odd(spark, odd, none):
    model, rest = class_model.learn(odd)
    got = class_model.scored(odd, model, rest)
    assert got.count() == odd.count() and got.where("score > 0 or n_tokens < 1").count() == 0
    model, rest = class_model.learn(none)
    assert class_model.scored(odd, model, rest).where("n_known > 0").count() == 0 and class_model.scored(none, model, rest).count() == 0


def plain_scores(texts, asked, model, rest):
    """The score by the model's definition, word by word; classes are taken from the model."""
    n = class_model.CLASSES + 1 + class_model.OPEN_CLASSES
    counts = collections.Counter(int(h) for t in class_model.tokens_of(pa.array(texts, pa.string())) for h in t.hashes)
    cls = dict(zip(model.core.words.hashes.tolist(), model.core.classes.tolist(), strict=True))
    cls |= {r.word & (2**64 - 1): r.cls for r in rest.collect()}
    assert set(cls) == set(counts) and all(cls[w] > class_model.CLASSES for w, c in counts.items() if c == 1 and w != int(class_model.END))
    moves, emitted = np.zeros((n, n)), collections.defaultdict(float)
    for t in class_model.tokens_of(pa.array(texts, pa.string())):
        for b, e in zip(t.bounds, t.bounds[1:], strict=False):
            before = 0
            for h in t.hashes[b:e].tolist():
                moves[before, cls[h]] += 1
                before = cls[h]
    share = (moves.sum(0) + 1) / (moves.sum() + n)
    moves = (moves + class_model.TRANSITION_FLOOR * share) / (moves.sum(1, keepdims=True) + class_model.TRANSITION_FLOOR)
    of_class = collections.defaultdict(list)
    for w, c in counts.items():
        of_class[cls[w]].append(c)
    for w, c in counts.items():
        emitted[w] = (c - class_model.DISCOUNT * (cls[w] > class_model.CLASSES)) / sum(of_class[cls[w]])
    unknown = {k: class_model.DISCOUNT * len(of_class[k]) / sum(of_class[k]) if of_class[k] else 1.0 for k in range(class_model.CLASSES + 1, n)}
    out = []
    for t in class_model.tokens_of(pa.array(asked, pa.string())):
        for b, e in zip(t.bounds, t.bounds[1:], strict=False):
            before, total = 0, 0.0
            for h, o in zip(t.hashes[b:e].tolist(), t.open_class[b:e].tolist(), strict=True):
                now = cls.get(h, o + class_model.CLASSES + 1)
                total += np.log10(moves[before, now]) + np.log10(emitted[h] if h in counts else unknown[now])
                before = now
            out.append(total)
    return out, moves, emitted, unknown, cls


@pytest.mark.parametrize("core_words", [class_model.CORE_WORDS, 40, 0])
def test_class_model_equals_plain_scores(spark, core_words):
    rng = random.Random(8)
    texts = [" ".join(f"{'abc'[rng.randrange(3)]}{int(rng.expovariate(0.02))}" for _ in range(rng.randrange(0, 40))) for _ in range(60)]
    asked = [*texts[:20], "", "zz unknown a1 words", "a1", "never seen before", *(f"q{i} a{i}" for i in range(30))]
    model, rest = class_model.learn(spark.createDataFrame([(t,) for t in texts], "text string"), core_words=core_words)
    want, moves, emitted, unknown, cls = plain_scores(texts, asked, model, rest)
    got = class_model.scored(spark.createDataFrame(list(enumerate(asked)), "i long, text string"), model, rest).orderBy("i").collect()
    assert np.allclose([r.score for r in got], want)
    # after any word, all known words and one unknown word of each open class make 1
    for before in (0, 1, class_model.CLASSES + 2):
        whole = sum(moves[before, cls[w]] * p for w, p in emitted.items()) + sum(moves[before, k] * p for k, p in unknown.items())
        empty = sum(moves[before, k] for k in range(class_model.CLASSES + 1) if k not in cls.values())
        assert abs(whole + empty - 1) < 1e-9


def test_directory_of_words():
    rng = np.random.default_rng(6)
    for n in (0, 1, 2, 1000):
        hashes = np.unique(np.concatenate([rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2), np.arange(min(n, 9), dtype=np.uint64)]))
        words = class_model.Words(hashes)
        assert words.places(hashes).tolist() == list(range(len(hashes)))
        others = np.setdiff1d(rng.integers(0, 1 << 63, 500, dtype=np.uint64), hashes)
        assert (words.places(others) == -1).all()


CLASHING = "doc_id long, text string, lang string, source string, _n long, _row string, kept string, n_tokens string, score string, _host string, _declared string, _language string, _language_evidence long, evidence string, key string, rows long, prior string, _quality_score string, `a.b` long"


def test_clashing_columns(spark):
    rows = [(i, f"some words of text {i} and more", "en", "a.org", i, "r", "k", "x", "y", "h", "d", "l", 5, "e", "key", 7, "p", "q", 3) for i in range(6)]
    frame = spark.createDataFrame(rows, CLASHING)
    model, rest = class_model.learn(frame)
    out = class_model.scored(frame, model, rest)
    assert {r["_n"] for r in out.collect()} == set(range(6)) and out.where("kept = 'k' and _row = 'r' and score < 0 and n_tokens = 8 and `a.b` = 3").count() == 6
    assert [c for c in out.columns if c not in class_model.ADDED] == [c for c in frame.columns if c not in (*class_model.ADDED, "text")]
    out = language_id.identify(frame, declared=F.col("lang"), host=F.col("source"))
    assert out.columns == [*(c for c in frame.columns if c != "_language"), "_language"] and out.where("_host = 'h' and _declared = 'd' and evidence = 'e' and prior = 'p' and rows = 7 and _language.language = 'en'").count() == 6
    out = quality.scored(frame, quality.learn(frame, frame.select("doc_id", (F.col("doc_id") % 2).alias("quality"))))
    assert out.where("_quality_score between 0 and 1 and _n >= 0").count() == 6 and sorted(out.columns) == sorted(frame.columns)


def plain_languages(rows):
    """(language, probability, text language) of each (text, declared, host, suffix) by the definition."""
    names = sorted({r[1] for r in rows if r[1] is not None})
    k, size = len(names), language_id.BUCKETS

    def grams(text):
        data = [32 if b in (32, 9, 10, 11, 12, 13) else b + 32 * (65 <= b <= 90) for b in (text or "").encode()]
        n = len(data)
        data += [32, 32]
        return [(((data[i] << 16 | data[i + 1] << 8 | data[i + 2]) * 0x9E3779B1) >> 12) & (size - 1) for i in range(max(n - 2, min(n, 1)))]

    counts = np.full((k, size), 0.5)
    for text, told, _, _ in rows:
        if told is not None:
            for g in grams(text):
                counts[names.index(told), g] += 1
    shares = counts / counts.sum(1, keepdims=True)
    logs = np.log((1 - language_id.COMMON) * shares + language_id.COMMON * shares.mean(0))
    evidence = [sum((logs[:, g] for g in gs), np.zeros(k)) * min(1, language_id.SATURATION / max(1, len(gs))) for gs in (grams(r[0]) for r in rows)]
    place = [int(np.argmax(e)) if e.any() else None for e in evidence]
    agree = np.full((k, k), 0.05 * language_id.DECLARED_WEIGHT / k) + np.eye(k) * 0.95 * language_id.DECLARED_WEIGHT
    tally = lambda at, value: np.array([sum(p == i and (at is None or r[at] == value) for r, p in zip(rows, place, strict=True)) for i in range(k)], float)
    for r, p in zip(rows, place, strict=True):
        if r[1] is not None and p is not None:
            agree[names.index(r[1]), p] += 1
    agree = np.log(agree / agree.sum(0, keepdims=True))
    lean = lambda own, on: (own + language_id.PRIOR_WEIGHT * on) / (own.sum() + language_id.PRIOR_WEIGHT)
    out = []
    for r, e, p in zip(rows, evidence, place, strict=True):
        prior = tally(None, None)
        prior = (prior + 1) / (prior.sum() + k)
        prior = lean(tally(3, r[3]), prior) if r[3] is not None else prior
        prior = lean(tally(2, r[2]), prior) if r[2] is not None else prior
        joint = e + np.log(prior) + (agree[names.index(r[1])] if r[1] is not None else 0)
        best = int(np.argmax(joint))
        out.append((names[best], 1 / np.exp(joint - joint.max()).sum(), names[p] if p is not None else None))
    return out


@pytest.mark.parametrize("heavy", [1000, 3])
def test_language_equals_plain_version(spark, heavy, monkeypatch):
    monkeypatch.setattr(language_id, "HEAVY", heavy)
    rng = random.Random(12)
    stock = {"en": "the cat and dog are in this house with all of them".split(), "fr": "le chat et chien sont dans cette maison avec tous les autres".split(), "de": "die katze und der hund sind in diesem haus mit allen anderen".split()}
    rows = [("", None, None, None), (None, "en", "x.org", "org"), ("a", "fr", None, "fr"), ("cat", None, "q", None)]
    for i in range(150):
        lang = rng.choice(list(stock))
        text = " ".join(rng.choice(stock[lang if rng.random() < 0.9 else rng.choice(list(stock))]) for _ in range(rng.randrange(0, 30)))
        host = rng.choice([None, "big.org", "big.org", "big.org", f"h{i % 9}.{lang}", "plain"])
        rows.append((text, rng.choice([lang, lang, None, "en"]), host, None if host is None or "." not in host else host.rsplit(".", 1)[1]))
    frame = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i long, text string, lang string, host string, suffix string").repartition(3)
    got = language_id.identify(frame, declared=F.col("lang"), host=F.col("host"), suffix=F.col("suffix")).orderBy("i").collect()
    for r, (language, sure, by_text) in zip(got, plain_languages(rows), strict=True):
        assert (r["_language"].language, r["_language"].text_language) == (language, by_text) and abs(r["_language"].probability - sure) < 1e-9


def test_class_of_a_word_does_not_depend_on_where_it_is_kept(spark, folder, monkeypatch):
    docs = spark.read.parquet(f"{folder}/documents.parquet").select("doc_id", "text")
    monkeypatch.setattr(class_model, "EXCHANGE_WORDS", 200)
    got = []
    for core in (300, 1 << 20):
        model, rest = class_model.learn(docs.where("doc_id % 5 > 0"), core_words=core)
        assert len(model.core.counts) <= core + 1 and (core > 300 or len(model.core.counts) >= 300)
        assert rest.where(f"(c > 1) != (cls between 1 and {class_model.CLASSES})").count() == 0
        got.append((model.moves, {r.doc_id: r.score for r in class_model.scored(docs, model, rest).collect()}))
        known = {r.word: r.cls for r in rest.collect()} | dict(zip(model.core.words.hashes.view(np.int64).tolist(), model.core.classes.tolist(), strict=True))
        got[-1] += (known,)
    assert got[0][2] == got[1][2] and np.allclose(got[0][0], got[1][0])
    assert got[0][1].keys() == got[1][1].keys() and all(abs(x - got[1][1][i]) < 1e-6 * abs(x) for i, x in got[0][1].items())


def test_exchange_raises_likelihood():
    rng = np.random.default_rng(6)
    n, k = 40, 4
    kind = rng.integers(0, 2, n)
    pairs = rng.poisson(np.where(kind[:, None] != kind[None, :], 20, 1)).astype(float)
    start = np.where(np.arange(n) == 0, 0, (np.arange(n) - 1) % k + 1)
    found = class_model.exchange(pairs, k)
    assert class_model.class_likelihood(pairs, found, k + 1) > class_model.class_likelihood(pairs, start, k + 1)
    assert found[0] == 0 and set(found[1:]) <= set(range(1, k + 1))


def licence_rows(frame):
    return collections.Counter((r.doc_id, r.first_word, r.n_words, r.template, round(r.dice, 9)) for r in frame.collect())


def test_licences(spark, duck, folder, odd, none):
    want = duck.execute(queries.oracle_sql()["op10_licence_scan"]).df()
    assert licence_rows(queries.op10_licence_scan(spark, folder)) == collections.Counter((r.doc_id, r.first_word, r.n_words, r.template, round(r.dice, 9)) for r in want.itertuples()) and len(want)
    gpl = next(t for name, t in licences.TEMPLATES if name == "GPL-3.0" and t.startswith("This program"))
    wrapped = "\n".join(f" * {gpl[i : i + 70]}" if i else f"/*\n * {gpl[:70]}" for i in range(0, len(gpl), 70) if gpl[i : i + 70])
    wrapped = re.sub(r"(\w)\n \* (\w)", r"\1\2", wrapped)
    full = next(t for name, t in licences.TEMPLATES if name == "MIT" and "CONTRACT" in t)
    texts = [
        (1, "x\nReleased under the MIT License.\ny", "old"), (2, "licensed under the\napache license version 2.0", None), (3, "released under the permissive licence", "l"), (4, None, "l"), (5, "", "l"),
        (1, "x\nReleased under the MIT License.\ny", "old"), (6, "Licensed under the\n" + "=" * 5000 + "\nApache License, Version 2.0.", "l"), (7, "int main() {\n" + wrapped + "\n return 0; }" * 300, "l"),
        (8, "one line of prose that says Licensed under CC BY-SA 4.0 in the middle of it", "l"), (9, f"Copyright me\n\n{full}\n", "l"), (10, "mit", "l"), (11, "the mit", "l"),
    ]
    frame = spark.createDataFrame(texts, "doc_id long, text string, licence string")
    rows = licences.scan(frame).collect()
    assert collections.Counter((r.doc_id, r.first_word, r.licence) for r in rows) == {(1, 1, "MIT"): 2, (2, 0, "Apache-2.0"): 1, (6, 0, "Apache-2.0"): 1, (7, 2, "GPL-3.0"): 1, (8, 6, "CC-BY-SA-4.0"): 1, (9, 2, "MIT"): 1}
    assert next(r for r in rows if r.doc_id == 9).n_words > 150
    assert licences.scan(odd).count() == 0 and licences.scan(none).count() == 0 and licences.scan(frame, templates=[("x", "one")]).count() == 0
    assert "Python" not in licences.scan(odd)._jdf.queryExecution().executedPlan().toString()


def test_licences_equal_sql_on_edited_texts(spark, duck):
    rng = random.Random(7)
    vocabulary = sorted({w for _, t in licences.TEMPLATES for w in licences.words_of(t)})
    rows = []
    for i in range(300):
        w = []
        for _ in range(rng.randrange(0, 4)):
            w += [rng.choice(vocabulary) for _ in range(rng.randrange(0, 30))]
            part = rng.choice(licences.TEMPLATES)[1].split()
            for _ in range(rng.choice([0, 0, 1, 2, 4])):
                at = rng.randrange(len(part))
                part[at : at + rng.randrange(0, 2)] = rng.choice([[], [rng.choice(vocabulary)], ["--"]])
            w += part
        rows.append((i, rng.choice([" ", "\n", " \n// "]).join(w)))
    duck.register("edited", pd.DataFrame(rows, columns=["doc_id", "text"]))
    want = duck.execute(licences.oracle("edited")).df()
    got = licence_rows(licences.scan(spark.createDataFrame(rows, "doc_id long, text string")))
    assert got == collections.Counter((r.doc_id, r.first_word, r.n_words, r.template, round(r.dice, 9)) for r in want.itertuples()) and len(want) > 200


def test_licence_pivots_lose_nothing(spark):
    """Whole texts: each that reaches the value with some template, all compared, has a match."""
    rng = random.Random(7)
    vocabulary = sorted({w for _, t in licences.TEMPLATES for w in licences.words_of(t)})
    rows = []
    for i in range(400):
        w = rng.choice(licences.TEMPLATES)[1].split()
        for _ in range(rng.randrange(0, 5)):
            w[rng.randrange(len(w))] = rng.choice(vocabulary)
        rows.append((i, " ".join(w)))
    got = {r.doc_id for r in licences.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, t in rows:
        a = set(licences.bigrams_of(licences.words_of(t)))
        if any(2 * len(a & set(b)) / (len(a) + len(b)) >= 0.8 for _, x in licences.TEMPLATES if a and (b := licences.bigrams_of(licences.words_of(x)))):
            assert i in got


def test_packing_long_text_and_other_columns(spark, library):
    text = " ".join(f"word{i}" for i in range(30_000))
    frame = spark.createDataFrame([(1, text, "x", 2), (2, "short", "y", 3)], "doc_id long, text string, ids string, `a.b` long")
    rows = packing.pack_documents(frame).orderBy("doc_id", "start").collect()
    assert [x for r in rows if r.doc_id == 1 for x in np.frombuffer(r.ids, "<u4")] == ids_of(library, text, 1)
    assert sum(r.length for r in rows if r.doc_id == 2) == len(ids_of(library, "short", 1))


def test_languages_of_pages(spark, folder):
    got = queries.language_id_of_pages(spark, folder).toPandas()
    pages = spark.read.parquet(f"{folder}/pages.parquet").toPandas()
    assert sorted(got.page_id) == sorted(pages.page_id) and got.probability.dropna().between(0, 1).all()
    known = got[got.declared.notna() & got.text_language.notna()]
    assert (known.text_language == known.declared).mean() > 0.9


def test_quality_of_an_empty_table(spark, none):
    labels = spark.createDataFrame([], "doc_id long, quality int")
    assert quality.scored(none, quality.learn(none, labels)).count() == 0


def test_copies_are_passed_over_before_their_prefixes():
    """Of texts in classes with copies, only those that may stand for a class are read again."""
    from types import SimpleNamespace

    bits, stand = np.zeros(2, np.uint8), np.zeros(2, np.uint8)
    bits[0], stand[0] = 0b0110, 0b1010  # spots 1 and 2 have copies; 1 and 3 stand for a class
    batch = pa.RecordBatch.from_arrays([pa.array([10, 11, 12, 13]), pa.array(["a b c d e f g"] * 4), pa.array([0, 1, 2, 3])], names=["node", "text", "spot"])
    frequency = SimpleNamespace(value=np.zeros(jaccard_join.BUCKETS, np.int32))
    made = lambda *among: [x for b in jaccard_join._prefixes(5, 75, frequency, SimpleNamespace(value=bits), *among)([batch]) for x in b.column(0).to_pylist()]
    assert made() == [10, 13] and made(SimpleNamespace(value=stand)) == [11]


def test_bucket_counts_add_up():
    page = np.full(jaccard_join.PAGE, 200, np.uint8).tobytes()
    batches = [pa.RecordBatch.from_arrays([pa.array([3, 5, 3]), pa.array([page] * 3, pa.binary())], names=["page", "counts"])] * 2
    found = {b.column(0)[0].as_py(): np.frombuffer(b.column(1)[0].as_py(), "<i4") for b in jaccard_join._added(batches)}
    assert {k: set(v.tolist()) for k, v in found.items()} == {3: {800}, 5: {400}}


def test_quality_learns_from_all_labels(spark, monkeypatch):
    monkeypatch.setattr(quality, "PART", 60)
    monkeypatch.setattr(quality, "BATCH", 25)
    seen = []
    totals = quality._totals
    monkeypatch.setattr(quality, "_totals", lambda blocks, count: seen.append((blocks.count(), blocks.selectExpr("sum(length(better))").first()[0])) or totals(blocks, count))
    docs = spark.createDataFrame([(i, ("Good words stand here, in a row. " if i % 3 else "X9 || %% ## 77 !! ") * (1 + i % 7)) for i in range(400)], "doc_id long, text string")
    labels = docs.selectExpr("doc_id", "cast(doc_id % 3 > 0 as int) as quality")
    model = quality.learn(docs, labels)
    assert seen[0][1] == 400 and seen[0][0] >= 16  # every label, in several blocks
    again = quality.learn(docs.repartition(7), labels.repartition(3))
    assert (model.weights == again.weights).all() and model.threshold == again.threshold
    right = quality.scored(docs, model).selectExpr("avg(cast((_quality_score >= 0.5) = (doc_id % 3 > 0) as int))").first()[0]
    assert right > 0.95


def test_packed_windows_leave_in_batches(spark, monkeypatch):
    """A window's ids leave a task in batches of bounded size, and its pieces are those of a window."""
    texts = [" ".join(f"word{i} and" for i in range(50 + 13 * k)) for k in range(60)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(60)), pa.array(texts)], names=["doc_id", "text"])
    monkeypatch.setattr(packing, "TaskContext", type("Here", (), {"get": staticmethod(lambda: type("Task", (), {"partitionId": lambda self: 3})())}))
    made = lambda: list(packing._packer(tokens.default_vocabulary(), 1, 2048, packing.LINEAR, packing.QUADRATIC)([batch]))
    whole = made()
    monkeypatch.setattr(packing, "BATCH_IDS", 5000)
    parts = made()
    assert len(whole) == 1 and len(parts) > 10 and max(sum(b.column(2).to_pylist()) for b in parts) <= 5000 + 2048
    assert pa.Table.from_batches(parts).to_pylist() == whole[0].to_pylist()


def test_sets_move_once(spark, monkeypatch):
    """The shingle sets of chosen nodes are shuffled once, and repeated rows of a node give one set."""
    plans = []
    monkeypatch.setattr(jaccard_join, "written", lambda frame, name: plans.append(frame) or workspace.written(frame, name))
    texts = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (1, "g h"), (2, "x y z u v w"), (3, "other")], "node long, text string")
    sets = {n: f for n, (_, f) in zip((1, 2), jaccard_join.distinct_sets(pa.array(["a b c d e f", "x y z u v w"]), 5), strict=True)}
    nodes = spark.createDataFrame([(n, int(f.sum(dtype=np.uint64).view(np.int64))) for n, f in sets.items()], "node long, k1 long")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        found, _ = jaccard_join._items_of(texts, nodes, 5)
        plan = plans[0]._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert {r.node: r["items"] for r in found.collect()} == {n: f.view(np.int64).tolist() for n, f in sets.items()} and found.count() == 2
    assert plan.count("Exchange hashpartitioning") == 2  # of the sets and of the nodes
