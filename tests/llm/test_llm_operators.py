"""Each operator against brute force or a round trip, on small tables with nulls, empty texts, ties and extra columns."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from lexbridge.llm import decontam, embeddings, huffman, linear, linedup, packing, quality, simhash, tokencounts, toxicity
from lexbridge.llm.components import components
from lexbridge.llm.html import extract, main_text, stretches
from lexbridge.llm.tokens import ChunkEncoder
from lexbridge.storage import Scratch

WORDS = "the of and river stone garden quiet letter morning window paper green table under walk light".split()
SCHEMA = "doc_id long, text string, lang string, length string, piece string"


def make(n, seed=0, size=40):
    rng = random.Random(seed)
    out = [(i, "\n".join(" ".join(rng.choice(WORDS) + str(rng.randint(0, 50)) for _ in range(rng.randint(1, size))) for _ in range(rng.randint(1, 4))), "en", "x", "y") for i in range(n)]
    out += [(n, None, None, None, None), (n + 1, "", "en", "x", "y"), (n + 2, "\n\n  \n", "en", "x", "y"), (n + 3, out[0][1], "en", "x", "y"), (n + 4, "word " * 9000, "en", "x", "y"), (n + 5, "É\u0000Ä É.\n" * 3, "fr", "x", "y")]
    return out


def tokenizer(name):
    return pytest.importorskip("lexbridge._tokenizer_assets").path(name)


def groups(pairs, nodes):
    up = {v: v for v in nodes}

    def find(v):
        while up[v] != v:
            v = up[v]
        return v

    for a, b in pairs:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {v: find(v) for v in nodes}


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_chunked_ids_equal_the_library(name):
    import pyarrow as pa
    from tokenizers import Tokenizer

    lib, ours = Tokenizer.from_file(tokenizer(name)), ChunkEncoder(tokenizer(name), 500)
    texts = [x[1] or "" for x in make(30)] + ["A,, B. c.. 'S, x's. É. ß, ×.", "<|ENDOFTEXT|> a<|endoftext|>.", "J̌ A. B,\nC.", " lead", "tail ", "a  b", "a  b", "it's I'll 1234 ½", "\x01 x \x01.", "日本 語　x", "a\tb\r\nc"]
    for _ in range(2):
        ids, lens = ours.encode(pa.array(texts))
        want = [lib.encode(t, add_special_tokens=False).ids for t in texts]
        assert lens.tolist() == list(map(len, want)) and ids.tolist() == sum(want, [])


def test_a_full_cache_keeps_what_several_batches_had():
    """Words that occur once fill the cache; common ones, also with signs after them, are encoded once all the same."""
    import pyarrow as pa

    path = tokenizer("byte_bpe_50k.json")
    e, asked = ChunkEncoder(path, 150), Counter()
    joined = e._joined
    e._joined = lambda chunks: (asked.update(chunks), joined(chunks))[1]
    for i in range(12):
        texts = [" ".join(f"{w}{sign} once{chr(97 + i)}{chr(97 + k)}" for k, w in enumerate(WORDS)) for sign in ("", "$$$", ".%%%", "!!", ",", "***", "&&&.", "###")] + ["it's a.b, x!'s é* 9.%\nend.***"]
        ids, lens = e.encode(pa.array(texts))
        rows = [e.lib.encode(t, add_special_tokens=False).ids for t in texts]
        assert ids.tolist() == sum(rows, []) and lens.tolist() == [len(r) for r in rows]
    assert len(e.known) <= 150 and all(asked[f" {w}"] == 1 for w in WORDS[1:])
    for i in range(60):  # a cache with too many common chunks starts anew
        texts = pa.array([" ".join(f"twice{chr(97 + i % 26)}{chr(97 + i // 26)}{chr(97 + k)}" for k in range(20))])
        for _ in range(2):
            assert e.encode(texts)[0].tolist() == e.lib.encode(texts[0].as_py(), add_special_tokens=False).ids
    assert len(e.known) <= 150


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    docs, path = make(60), tokenizer("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    ids = {d[0]: np.array(lib.encode(d[1] or "", add_special_tokens=False).ids + [1], "<u4") for d in docs}
    rows = packing.pack(spark.createDataFrame(docs, SCHEMA), path, 256, 1).collect()
    assert sum(r["length"] for r in rows) == sum(map(len, ids.values()))
    for r in rows:
        own = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert r["start"] == 256 * r["piece"] and len(own) == r["length"] and zlib.crc32(own.tobytes()) == r["ids_crc32"]
    bins = defaultdict(list)
    for r in rows:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for held in bins.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= 256
    assert len(bins) == packing.lower_bound(Counter(r["length"] for r in rows), 256)
    assert packing.pack(spark.createDataFrame([], SCHEMA), path).count() == 0


def test_bin_completion_finds_the_optimum():
    rng = random.Random(4)

    def fewest(items, capacity):
        best = [len(items)]

        def go(rest, bins):
            if len(bins) >= best[0]:
                return
            if not rest:
                best[0] = len(bins)
                return
            for i, room in enumerate(bins):
                if room >= rest[0] and room not in bins[:i]:
                    go(rest[1:], [*bins[:i], room - rest[0], *bins[i + 1 :]])
            go(rest[1:], [*bins, capacity - rest[0]])

        go(sorted(items, reverse=True), [])
        return best[0]

    over = 0
    for _ in range(40):
        items = [rng.randint(5, 60) for _ in range(rng.randint(1, 10))]
        made = packing.bin_completion(dict(Counter(items)), 100)
        assert Counter({x: k * t for f, t in made for x, k in f} and [x for f, t in made for _ in range(t) for x, k in f for _ in range(k)]) == Counter(items)
        over += sum(t for _, t in made) - fewest(items, 100)
    assert over == 0


def test_branch_and_bound_beats_best_fit():
    """Lists on which best-fit decreasing is a bin too many, so the search has to run."""
    for items, capacity, bins in (([6, 5, 5, 4, 4, 3, 3], 10, 3), ([44, 44, 43, 43, 42, 42, 14, 14, 14, 100, 58, 58, 57, 57, 56, 56], 100, None), ([7, 6, 5, 5, 4, 3], 15, 2)):
        made = packing.bin_completion(dict(Counter(items)), capacity)
        assert Counter(x for f, t in made for _ in range(t) for x, k in f for _ in range(k)) == Counter(items)
        greedy = packing.best_fit(Counter(items), capacity)
        assert sum(t for _, t in made) <= (bins or len(greedy))
    rng, better = random.Random(11), 0
    for _ in range(60):
        items = Counter(rng.choice([7, 9, 11, 13, 16, 19, 21, 26, 31, 33]) for _ in range(24))
        made = sum(t for _, t in packing.bin_completion(dict(items), 50))
        assert packing.lower_bound(items, 50) <= made <= len(packing.best_fit(items, 50))
        better += made < len(packing.best_fit(items, 50))
    assert better > 0


def test_fillings_are_undominated_and_leave_out_no_optimum():
    rng = random.Random(12)
    for _ in range(50):
        items = [rng.randint(2, 20) for _ in range(9)]
        count, room = np.bincount(items, minlength=41), rng.randint(5, 40)
        found = [f for f in packing.fillings(count, room, 10_000) if f]
        ways = {tuple(sorted((x for i, x in enumerate(items) if m >> i & 1), reverse=True)) for m in range(1 << 9)}
        fits = {w for w in ways if 0 < sum(w) <= room}
        assert set(found) <= fits and len(found) == len(set(found))
        assert max(map(sum, found), default=0) == max(map(sum, fits), default=0)
        for f in found:  # no unused length fits beside it, or in place of one of its own
            left = count - np.bincount(f, minlength=41)
            waste = room - sum(f)
            assert not left[1 : waste + 1].any() and not any(left[x + 1 : x + waste + 1].any() for x in f)


def test_hot_lengths_are_dealt_into_buckets(spark):
    rows = [(i, 0, 64 if i % 3 else 30 + i % 7) for i in range(500)]
    placed = packing.place(spark.createDataFrame(rows, "doc_id long, piece int, length long"), 64, per_task=20).collect()
    held = defaultdict(list)
    for r in placed:
        held[r["sequence_id"]].append((r["offset"], r["length"]))
    assert len(placed) == 500 and all(sum(n for _, n in v) <= 64 and [o for o, _ in sorted(v)] == [sum(n for _, n in sorted(v)[:k]) for k in range(len(v))] for v in held.values())


def brute_lines(docs, min_chars, min_docs):
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    held = defaultdict(set)
    for doc, text, *_ in docs:
        for line in (text or "").split("\n"):
            if len(key(line)) >= min_chars:
                held[key(line)].add(doc)
    common = {k: max(v) for k, v in held.items() if len(v) >= min_docs}
    return {doc: [x for x in (text or "").split("\n") if common.get(key(x), doc) == doc] for doc, text, *_ in docs}


def test_line_dedup_both_ways_and_back(spark):
    docs = make(20)
    shared = "This Line is on many pages, with ÄÖ and more than forty characters"
    docs = [(d, (t or "") + "\n" + (shared if d % 2 else f"  {shared.upper() if d % 4 else shared} \r"), *r) for d, t, *r in docs]
    df = spark.createDataFrame(docs, SCHEMA)
    want = brute_lines(docs, 40, 5)
    for limit in (32 << 20, -1):
        got = {r["doc_id"]: r for r in linedup.dedup_lines(df, broadcast_bytes=limit).collect()}
        assert {d: r["text"] for d, r in got.items()} == {d: "\n".join(x) for d, x in want.items()}
        assert all(r["n_lines"] - r["n_dropped"] == len(want[d]) for d, r in got.items())
    index = linedup.LineIndex(spark).insert(df)
    late = [d for d in docs if d[0] > 3]
    index.delete(spark.createDataFrame(late, SCHEMA))
    assert index.common().count() == 0 and sum(r["n_keys"] for r in index.filters.collect()) == 0
    index.insert(spark.createDataFrame(late, SCHEMA)).insert(df)
    assert sorted(map(tuple, index.counts.collect())) == sorted(map(tuple, linedup.reference_counts(linedup.references(df)).collect()))
    index.delete(spark.createDataFrame(docs[-3:-1], SCHEMA)).insert(spark.createDataFrame(docs[-3:-1], SCHEMA))
    assert sorted(map(tuple, index.counts.collect())) == sorted(map(tuple, linedup.reference_counts(linedup.references(df)).collect()))
    passed = index.passed().select("h1", "h2").distinct().collect()
    assert {tuple(r) for r in index.common().select("h1", "h2").collect()} <= {tuple(r) for r in passed} and len(passed) < index.counts.count()
    assert {r["doc_id"]: r["text"] for r in index.drop_lines(df).collect()} == {d: "\n".join(x) for d, x in want.items()}
    assert linedup.dedup_lines(spark.createDataFrame([], SCHEMA)).count() == 0


def test_line_dedup_with_clashing_columns(spark):
    line = "a line of more than forty code points, held by many documents here"
    df = spark.createDataFrame([(i, 7, line, 5, "a", "b", 1) for i in range(6)], "doc_id int, n_lines int, text string, _doc int, _hit string, _gone string, shard int")
    for limit in (32 << 20, -1):
        got = linedup.dedup_lines(df, broadcast_bytes=limit)
        assert got.columns == ["doc_id", "text", "_doc", "_hit", "_gone", "shard", "n_lines", "n_dropped"]
        assert sorted((r["doc_id"], r["text"], r["_doc"], r["n_lines"], r["n_dropped"]) for r in got.collect()) == [(i, "", 5, 1, 1) for i in range(5)] + [(5, line, 5, 1, 0)]


def test_null_doc_ids_keep_their_lines(spark):
    line = "a line of more than forty code points, held by many documents here"
    rows = [(i if i else None, line, "en", "x", "y") for i in range(7)]
    got = linedup.dedup_lines(spark.createDataFrame(rows, SCHEMA)).collect()
    assert sorted((r["doc_id"] or 0, r["text"]) for r in got) == [(0, line)] + [(i, "") for i in range(1, 6)] + [(6, line)]


def test_cuckoo_filter_inserts_and_deletes():
    keys = np.random.default_rng(1).integers(-(2**62), 2**62, 3000)
    made = linedup.CuckooFilter.of(keys)
    assert made.contains(keys).all()
    others = np.random.default_rng(2).integers(-(2**62), 2**62, 20000)
    assert made.contains(others).mean() < 0.01
    assert all(made.delete(k) for k in keys[:1500].tolist())
    assert made.contains(keys[1500:]).all() and made.contains(keys[:1500]).mean() < 0.01
    assert (linedup.CuckooFilter.load(made.dump()).table == made.table).all()


def ledger_rows(spark, rows):
    return spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, source string, lang string, tokenizer string, n_tokens int, n_chars int, alive string")


def totals(ledger):
    return sorted(map(tuple, ledger.totals().collect()), key=str)


def test_token_ledger_is_idempotent(spark):
    path = Scratch(spark, "test").path("ledger")
    ledger = tokencounts.TokenLedger(spark, path)
    assert totals(ledger) == [] and ledger.batches() == []
    load = ledger_rows(spark, [(1, "s", "en", "v1", 5, 20), (2, "s", "en", "v1", 7, 30), (2, "s", "en", "v2", 9, 30), (3, None, None, "v1", None, None), (2, "s", "en", "v1", 6, 30), (None, "s", "en", "v1", 1, 2)])
    ids = lambda *x: spark.createDataFrame([(i,) for i in x], "doc_id long")
    assert ledger.commit("b1", load) and not ledger.commit("b1", load)
    assert ledger.commit("b2", deletes=ids(1, 99, None)) and ledger.commit("b3", deletes=ids(1))
    want = [(None, None, "v1", 1, 0, 0), ("s", "en", "v1", 2, 8, 32), ("s", "en", "v2", 1, 9, 30)]
    assert totals(ledger) == sorted(want, key=str)
    assert ledger.commit("b4", ledger_rows(spark, [(2, "t", "en", "v1", 10, 40)]))
    want = [(None, None, "v1", 1, 0, 0), ("s", "en", "v1", 1, 1, 2), ("s", "en", "v2", 1, 9, 30), ("t", "en", "v1", 1, 10, 40)]
    assert totals(ledger) == sorted(want, key=str)
    ledger.compact()
    again = tokencounts.TokenLedger(spark, path)
    assert again.batches() == ["b1", "b2", "b3", "b4"] and totals(again) == sorted(want, key=str)
    assert not again.commit("b1", load) and not again.commit("b2", deletes=ids(1)) and totals(again) == sorted(want, key=str)
    assert again.commit("b5", deletes=spark.createDataFrame([(2, "v2")], "doc_id long, tokenizer string")) and again.commit("b6")
    want[2] = ("s", "en", "v2", 0, 0, 0)
    assert totals(again) == sorted(want, key=str) and again.documents().count() == 2
    again.compact()
    assert totals(again) == sorted(want, key=str) and len(again.batches()) == 6


def test_token_counts_equal_the_library(spark):
    from tokenizers import Tokenizer

    docs, files = make(12), {n: tokenizer(f"{n}.json") for n in ("word_bpe_49k", "byte_bpe_50k")}
    lib = {n: Tokenizer.from_file(f) for n, f in files.items()}
    rows = spark.createDataFrame([(*d[:3], "s") for d in docs], "doc_id long, text string, lang string, source string")
    got = {(r["doc_id"], r["tokenizer"]): (r["n_tokens"], r["n_chars"]) for r in tokencounts.by_tokenizer(tokencounts.counted(rows, files), list(files)).collect()}
    assert got == {(d[0], n): (len(lib[n].encode(d[1] or "", add_special_tokens=False).ids), len(d[1] or "")) for d in docs for n in files}


def test_html(spark):
    page = "<html><head><title>t</title><style>p{}</style><script>var x='</p>';</script></head><body><nav><ul><li><a href=/>menu</a></ul></nav><div class=\"ad\">buy</div><article><h1>Head</h1><p><b>One &amp; two\n  three<br>four<p>Five &#233; &copy;</p><aside>side</aside><form><p>mail</p></form><section class='comments'><p>me too</p></section></article><footer>foot</footer></body>"
    assert main_text(page) == "Head\n\nOne & two three four\n\nFive é ©"
    long = "plain words " * 20
    assert main_text(f"<div id=menu><a>x</a></div><div><p>{long}</p><p>end</p></div><div class='side-bar sidebar'><p>{long}</p></div>") == f"{long.strip()}\n\nend"
    assert main_text("<article><p>cut off <a hr") == "cut off" and main_text("<p>&lt;b&gt;") == "<b>"
    df = spark.createDataFrame([(1, "u", None, "z"), (2, None, "", "z"), (3, "u", page, "z")], "page_id long, url string, html string, text string")
    got = {r["page_id"]: (r["text"], r["n_chars"]) for r in extract(df).collect()}
    assert got[1] == got[2] == ("", 0) and got[3][1] == len(main_text(page))


def test_html_windows_decide():
    """What the tags leave open is settled by the sums: the same lines stay or go with the text around them."""
    long = "plain words " * 20
    page = lambda *blocks: "<div>" + "".join(blocks) + "</div>"
    assert main_text(page("<p>Posted in misc</p>", "<nav>x</nav>", f"<p>{long}</p>", "<p>Short end</p>")) == f"{long.strip()}\n\nShort end"
    assert main_text(page("<p>Posted in misc</p>", f"<p>{long}</p>")) == f"Posted in misc\n\n{long.strip()}"
    widgets = "<form>a</form>" * 4
    assert main_text(f"<article><p>{long}</p>{widgets}<p>Share</p>{widgets}<p>{long}</p></article>") == f"{long.strip()}\n\n{long.strip()}"
    assert main_text(f"<article><p>{long}</p><form>a</form><p>Share</p><p>{long}</p></article>") == f"{long.strip()}\n\nShare\n\n{long.strip()}"


def test_html_stretches_against_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(300):
        weight = rng.choice([0, 0, 0, 5, 30, 100], rng.integers(1, 25))
        sums = [sum(weight[i : i + 3]) for i in range(len(weight))]
        runs, i = [], 0
        while i < len(weight):
            j = i
            while j < len(weight) and sums[j] > 0:
                j += 1
            if j > i:
                runs.append((i, j))
            i = max(j, i + 1)
        kept = [(a, b) for a, b in runs if max(sums[a:b]) >= 86]
        if not kept and runs:
            kept = [max(runs, key=lambda r: sum(weight[r[0] : r[1]]))]
        assert stretches(weight.astype(np.int64)) == kept


def test_html_of_odd_pages():
    assert main_text("<html><head><meta charset=utf-8><body><p>Kept text</p>") == "Kept text"
    assert main_text("<body class='content no-sidebar'><div class='content no-sidebar'><p>Kept text</p></div>") == "Kept text"
    assert main_text("<div class='sidebar'><p>Only text</p></div>") == "Only text"
    assert main_text("<article><title-card>Card</title-card><p>Kept text</p></article>") == "Card\n\nKept text"
    assert main_text("<article><div class='article-header'><h1>Headline</h1></div><p>Kept text</p></article>") == "Headline\n\nKept text"
    assert main_text("<article><p>One <button>copy</button> line <label>x</label>only</p></article>") == "One line only"
    assert main_text("<article><p>a</p><svg viewBox='0'/><p>b</p></article>") == "a\n\nb"
    assert main_text("<article><p>a</p><div class='postComments'>c</div><div class=related-posts>d</div><p>b</p></article>") == "a\n\nb"


def labelled(n, seed=0):
    rng = random.Random(seed)
    docs, marks = [], []
    for i in range(n):
        words = [rng.choice(WORDS) for _ in range(rng.randint(20, 60))]
        toxic, good = i % 4 == 0, i % 3 != 0
        if toxic:
            words.insert(rng.randrange(len(words)), rng.choice(["vilethug", "scumbagger"]))
        docs.append((i, " ".join(w + ("" if good else "***") for w in words), "en", "x", "y"))
        marks.append((i, int(good), int(toxic)))
    return docs + [(n, None, None, None, None), (n + 1, "", "en", "x", "y")], marks


@pytest.mark.parametrize(("module", "label"), [(toxicity, "toxic"), (quality, "quality")])
def test_classifiers_on_held_out_rows(spark, module, label):
    docs, marks = labelled(900)
    df, labels = spark.createDataFrame(docs, SCHEMA), spark.createDataFrame(marks, "doc_id long, quality int, toxic int")
    model = module.train(*linear.labelled_sample(df, labels, label, linear.fold("_id", 3) != 1, 500))
    scored = getattr(module, f"score_{label if label == 'quality' else 'toxicity'}")(df, *model).collect()
    truth = {m[0]: m[1 if label == "quality" else 2] for m in marks}
    held = [(r["score"] >= 0.7, truth[r["doc_id"]]) for r in scored if r["doc_id"] in truth and zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1]
    assert np.mean([a == b for a, b in held]) > 0.95 and len(scored) == len(docs)
    assert all(0 <= r["score"] <= 1 for r in scored)
    bare = module.train([], np.zeros(0))
    assert 0 <= module.score_texts(["", "a b"], *bare)[0] <= 1


def test_simhash_against_all_pairs(spark):
    docs = make(40, size=12)
    docs += [(100 + i, " ".join(docs[i][1].split()[:-1]) + " end", "en", "x", "y") for i in range(10)]
    lower = {c: c + 32 for c in range(65, 91)}

    def brute(text):
        w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(lower))
        shingles = [" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
        h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0

    fp = {d[0]: brute(d[1]) for d in docs}
    pairs = [(a, b) for a in fp for b in fp if a < b and (fp[a] ^ fp[b]).bit_count() <= 2]
    want = groups(pairs, fp)
    got = {r["doc_id"]: r for r in simhash.near_duplicates(spark.createDataFrame(docs, SCHEMA)).collect()}
    assert {d: r["fp"] & (1 << 64) - 1 for d, r in got.items()} == fp
    assert {d: r["component_id"] for d, r in got.items()} == want


@pytest.mark.parametrize("most", [4, 64, 512])
def test_bit_sliced_links_in_cut_blocks(most):
    rng = np.random.default_rng(3)
    base = rng.integers(0, 2**63, 60, dtype=np.uint64)
    fps = set(base.tolist())
    for b in base.tolist():
        for _ in range(4):
            for k in rng.integers(0, 64, rng.integers(1, 4)).tolist():
                b ^= 1 << k
            fps.add(b)
    fps = np.array(sorted(fps), np.uint64)
    apart = np.bitwise_count(fps[:, None] ^ fps[None])
    close = {(a, b) for a, b in np.argwhere(apart <= 2).tolist() if a < b}
    for size in ([len(fps)], [1, 2, 3, 1, 70, 64, len(fps) - 141]):
        block = np.repeat(np.arange(len(size)), size)
        got = [x for i, j in simhash.near(simhash.bit_rows(fps), np.array(size), 2, 1000) for x in zip(i.tolist(), j.tolist(), strict=True)]
        assert sorted(got) == sorted((a, b) for a, b in close if block[a] == block[b])
    want = groups(close, range(len(fps)))
    assert simhash.link_blocks(fps, np.array([len(fps)]), [list(range(64))], 2, most).tolist() == [want[k] for k in range(len(fps))]


def test_bit_planes_with_a_radius_for_each_row():
    rng = np.random.default_rng(8)
    bits = rng.integers(0, 2, (150, 512)).astype(np.uint8)
    bits[75:] = bits[:75] ^ (rng.random((75, 512)) < 0.05)
    radius = rng.integers(10, 40, 150).astype(float)
    got = {x for i, j in simhash.near(bits, np.array([150]), radius) for x in zip(i.tolist(), j.tolist(), strict=True)}
    apart = (bits[:, None] != bits[None]).sum(axis=2)
    assert got >= {(i, j) for i in range(150) for j in range(i + 1, 150) if apart[i, j] <= (radius[i] + radius[j]) / 2}
    assert all(apart[i, j] <= 40 for i, j in got)


def test_no_block_is_compared_without_bit_planes(spark, monkeypatch):
    """Small blocks too go through the carry-save counters."""
    calls, real = [], simhash.near
    monkeypatch.setattr(simhash, "near", lambda *a, **k: calls.append(len(a[0])) or real(*a, **k))
    fps = np.array([1, 3, 1 << 40, 1 << 41], np.uint64)
    assert simhash.link_blocks(fps, np.array([2, 2]), [list(range(64))] * 2, 2).tolist() == [0, 0, 2, 2] and calls == [4]


def test_hot_keys_are_joined_apart(spark):
    from lexbridge.llm.skew import join_names

    rows = spark.createDataFrame([(i, 0 if i % 3 else i) for i in range(9000)] + [(-1, None)], "id long, k long")
    names = spark.createDataFrame([(i, str(i)) for i in range(0, 8000, 2)], "k long, name string")
    want = {(r["id"], str(r["k"]) if r["k"] is not None and r["k"] % 2 == 0 and r["k"] < 8000 else None) for r in rows.collect()}
    assert {tuple(r) for r in join_names(rows, names, ["k"]).select("id", "name").collect()} == want


def test_wide_groups_find_similar_texts(spark):
    rng = random.Random(8)
    base = [[rng.choice(WORDS) + str(rng.randint(0, 99)) for _ in range(200)] for _ in range(8)]
    docs = [(i, " ".join(w), "en", "x", "y") for i, w in enumerate(base)]
    for i, w in enumerate(base[:5]):
        other = list(w)
        other[50], other[150] = "changed", "also"
        docs.append((50 + i, " ".join(other), "en", "x", "y"))
    docs += [(90, docs[7][1], "en", "x", "y"), (91, None, None, None, None), (92, "", "en", "x", "y")]
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(spark.createDataFrame(docs, SCHEMA)).collect()}
    assert got == {i: i for i in range(8)} | {50 + i: i for i in range(5)} | {90: 7, 91: 91, 92: 91}


def jaccard_groups(docs):
    sets = {}
    for d, t, *_ in docs:
        w = t.split()
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
    holds, common = defaultdict(list), Counter()
    for d, s in sets.items():
        for x in s:
            common.update((other, d) for other in holds[x])
            holds[x].append(d)
    links = {(a, b) for (a, b), c in common.items() if c / (len(sets[a]) + len(sets[b]) - c) >= 0.8}
    return links, groups(links, sets)


def test_lone_pairs_are_found_and_verified(spark):
    rng, docs = random.Random(9), []
    for i in range(300):
        words = [rng.choice(WORDS) + str(rng.randint(0, 99)) for _ in range(rng.randint(80, 160))]
        other = list(words)
        for k in rng.sample(range(len(words)), rng.choice([2, 2, 3, 4])):
            other[k] = f"changed{k}"
        docs += [(i, " ".join(words), "en", "x", "y"), (1000 + i, " ".join(other), "en", "x", "y")]
    links, want = jaccard_groups(docs)
    assert 100 < len(links) < 250
    assert {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(spark.createDataFrame(docs, SCHEMA)).collect()} == want


def test_large_blocks_lose_no_pair(spark):
    """A passage of 4,400 texts puts them in common blocks; few of them are similar."""
    rng, docs = random.Random(4), []
    passage = " ".join(rng.choice(WORDS) + str(rng.randint(0, 99)) for _ in range(12))
    for i in range(2200):
        words = [rng.choice(WORDS) + str(rng.randint(0, 99)) for _ in range(6)]
        docs += [(i, f"{passage} {' '.join(words)}", "en", "x", "y"), (5000 + i, f"{passage} {' '.join(words[:-1])} other{i}", "en", "x", "y")]
    sets = {d: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} for d, w in ((d, t.split()) for d, t, *_ in docs)}
    want = {i: i for i in range(2200)} | {5000 + i: i if len(sets[i] & sets[5000 + i]) / len(sets[i] | sets[5000 + i]) >= 0.8 else 5000 + i for i in range(2200)}
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(spark.createDataFrame(docs, SCHEMA)).collect()}
    assert len(set(want.values())) == 2200 and got == want


def test_parities_never_exceed_the_difference():
    rng = np.random.default_rng(5)
    for n, m, both in [(0, 3, 0), (400, 600, 350), (1000, 1100, 990), (5000, 900, 100), (3000, 3000, 3000)]:
        pool = rng.integers(0, 1 << 63, n + m - both, dtype=np.uint64)
        a, b = pool[:n], pool[n - both :]
        p, q = simhash._parities(a), simhash._parities(b)
        coarse = np.bincount((a & np.uint64(511)).astype(np.int64), minlength=512) & 1
        assert 8 * len(p) >= max(512, n) and np.array_equal(np.unpackbits(simhash._folded(p, 64)), coarse)
        assert simhash._apart(p, q) == simhash._apart(q, p) <= n + m - 2 * both


def test_long_unlike_texts_are_ruled_out_before_their_sets(spark, monkeypatch):
    """Texts with a half in common share rare shingles; similar ones have a bucket number that differs or not."""
    rng, docs, table, kept = random.Random(12), [], Scratch.table, {}
    text = lambda n: [rng.choice(WORDS) + str(rng.randint(0, 99)) for _ in range(n)]
    for i in range(6):
        half = text(1500)
        docs += [(i, " ".join(half + text(1500)), "en", "x", "y"), (100 + i, " ".join(text(1500) + half), "en", "x", "y")]
        alike = text(1000)
        docs += [(200 + i, " ".join(alike), "en", "x", "y"), (300 + i, " ".join(alike + text(60 + 30 * i)), "en", "x", "y")]

    def counted(self, df, name):
        out = table(self, df, name)
        if name.startswith(("pairs", "sets")):
            kept[name] = out.select("a", "b").collect() if name.startswith("pairs") else out.count()
        return out

    monkeypatch.setattr(Scratch, "table", counted)
    links, want = jaccard_groups(docs)
    assert {r["doc_id"]: r["component_id"] for r in simhash.similar_groups(spark.createDataFrame(docs, SCHEMA)).collect()} == want
    pairs = {tuple(r) for name, rows in kept.items() if name.startswith("pairs") for r in rows}
    assert len(links) == len(pairs) == 6 and sum(n for name, n in kept.items() if name.startswith("sets")) <= 2 * 6


def test_components_of_chains_and_stars(spark):
    edges = [(i, i + 1) for i in range(30)] + [(100, i) for i in range(101, 140)] + [(5, 5)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long"), Scratch(spark, "test")).collect()}
    assert got == {i: 0 for i in range(31)} | {i: 100 for i in range(100, 140)}


def test_embeddings_against_all_pairs(spark):
    rng = np.random.default_rng(5)
    base = rng.normal(size=(25, 16))
    rows = [(i, v.tolist(), i % 2) for i, v in enumerate(base)]
    rows += [(100 + i, (base[i % 25] + 0.12 * rng.normal(size=16)).tolist(), (i % 25) % 2) for i in range(60)]
    rows += [(300, rows[0][1], 0), (301, rows[0][1], 0), (302, rows[0][1], 1), (303, rows[0][1], None), (304, None, 0), (305, [0.0] * 16, 0), (306, [float("nan")] * 16, 0), (307, [1.0, None], 0), (308, [], 0), (309, [1e300] * 16, 0)]
    ok = {i: (np.array(v), y) for i, v, y in rows if v and y is not None and None not in v and np.isfinite(v).all() and np.any(v)}
    unit = {i: v / np.abs(v).max() / np.linalg.norm(v / np.abs(v).max()) for i, (v, _) in ok.items()}
    pairs = [(a, b) for a in ok for b in ok if a < b and ok[a][1] == ok[b][1] and unit[a] @ unit[b] >= 0.93]
    want, n = groups(pairs, [r[0] for r in rows]), Counter(x for p in pairs for x in p)
    df = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<double>, label int, cid string")
    for most in (4096, 3):
        for r in embeddings.near_vectors(df, most=most).collect():
            assert (r["component_id"], r["n_links"], r["kept"]) == (want[r["vec_id"]], n[r["vec_id"]], want[r["vec_id"]] == r["vec_id"])
    assert embeddings.near_vectors(df.limit(0)).count() == 0


def test_a_dense_group_is_linked_across_tiles(spark):
    rng = np.random.default_rng(6)
    base = rng.normal(size=64)
    rows = [(i, (base + 0.15 * rng.normal(size=64)).astype(np.float32).tolist(), 1) for i in range(600)]
    unit = np.array([r[1] for r in rows], np.float32).astype(float)
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    close = unit @ unit.T >= 0.93
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r["vec_id"]: r["n_links"] for r in embeddings.near_vectors(df, most=64).collect()}
    assert [got[i] for i in range(600)] == (close.sum(axis=1) - 1).tolist()


def test_recall_of_buckets_at_the_threshold():
    rng = np.random.default_rng(7)
    x, y = rng.normal(size=(2, 2000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    y -= (x * y).sum(axis=1, keepdims=True) * x
    z = 0.93 * x + np.sqrt(1 - 0.93**2) * y / np.linalg.norm(y, axis=1, keepdims=True)
    for tables, hashes in ((6, 2), (12, 3)):
        lsh = embeddings.CrossPolytope(64, tables, hashes)
        a, b = (lsh.codes(lsh.tops(v)) for v in (x, z))
        assert np.mean([bool(set(p) & set(q)) for p, q in zip(a.tolist(), b.tolist(), strict=True)]) >= 0.99


def test_token_files_round_trip(spark):
    from tokenizers import Tokenizer

    docs, path = make(50), tokenizer("byte_bpe_50k.json")
    random.Random(1).shuffle(docs)
    lib, folder = Tokenizer.from_file(path), Scratch(spark, "test").path("ids")
    huffman.write_ids(spark.createDataFrame(docs, SCHEMA), folder, path, 2)
    got, start = {r["doc_id"]: r for r in huffman.read_ids(spark, folder).collect()}, 0
    for d in sorted(docs):
        ids = lib.encode(d[1] or "", add_special_tokens=False).ids + [2]
        r = got[d[0]]
        assert (r["start"], r["n_tokens"], r["ids"]) == (start, len(ids), ids)
        assert r["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)


@pytest.mark.parametrize(("n", "limit"), [(1, 4), (2, 1), (7, 3), (300, 9), (300, 15)])
def test_code_lengths_are_complete_and_limited(n, limit):
    counts = (2.0 ** np.minimum(np.arange(n), 40)).astype(np.int64)
    bits = huffman.code_lengths(counts, limit)
    assert bits.max() <= limit and (n == 1 or np.isclose((2.0**-bits).sum(), 1))
    assert (np.diff(bits[np.argsort(counts, kind="stable")]) <= 0).all()


def brute_hits(docs, items, width):
    cut = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
    out = {}
    for doc, text, *_ in docs:
        w, hit, found = cut(text), set(), set()
        for item, other in items:
            q = cut(other)
            k = min(width, len(q))
            for a in range(len(q) - k + 1 if k else 0):
                for p in range(len(w) - k + 1):
                    if w[p : p + k] == q[a : a + k]:
                        hit |= set(range(p, p + k))
                        found.add(str(item))
        out[doc] = (len(w), len(hit), sorted(found))
    return out


def test_decontamination_against_brute_force(spark):
    rng = random.Random(2)
    items = [(i, " ".join(rng.choice(WORDS) for _ in range(rng.randint(11, 16)))) for i in range(6)] + [(10, "Quiet, garden!"), (11, None), (12, "..."), (13, "zebra"), (14, "the " * 14)]
    docs = [(i, " ".join(rng.choice(WORDS) for _ in range(60)), "en", "x", "y") for i in range(25)]
    docs += [(30 + i, f"{docs[i][1]} {items[i][1].upper()}! {docs[i][1]}", "en", "x", "y") for i in range(6)]
    docs += [(40, items[0][1] * 2, "en", "x", "y"), (41, " ".join(items[1][1].split()[:9]), "en", "x", "y"), (42, None, None, None, None), (43, "", "en", "x", "y"), (44, "the " * 30, "en", "x", "y"), (45, "É " + items[2][1], "fr", "x", "y")]
    df, bench = spark.createDataFrame(docs, SCHEMA), spark.createDataFrame([(*r, "q") for r in items], "item_id long, text string, w string")
    got = {r["doc_id"]: (r["n_words"], r["n_hit"], r["items"]) for r in decontam.contamination(df, bench).collect()}
    assert got == brute_hits(docs, items, 10)
    empty = spark.createDataFrame([], SCHEMA)
    assert decontam.contamination(empty, bench).count() == 0
    assert decontam.contamination(df, bench.limit(0)).where("contaminated").count() == 0


def test_proximity_matches(spark):
    docs = spark.createDataFrame([(1, "alpha x x beta x x gamma", "en", "x", "y"), (2, "alpha " + "x " * 40 + "beta gamma", "en", "x", "y"), (3, "gamma beta alpha", "en", "x", "y")], SCHEMA)
    index = decontam.PositionalIndex(docs)
    found = index.proximity(spark.createDataFrame([(7, "Alpha beta gamma")], "item_id long, text string"), span=8).select("doc_id").distinct().collect()
    assert sorted(r["doc_id"] for r in found) == [1, 3]


def test_sha_of_kept_text_is_lowercase_hex(spark):
    got = spark.range(1).select(F.sha2(F.lit("ä").cast("binary"), 256)).first()[0]
    assert got == hashlib.sha256("ä".encode()).hexdigest()
