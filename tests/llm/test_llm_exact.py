"""Operators with exact answers, against brute force and round trips, with edge cases."""

import hashlib
import random
import re
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from netrecur.llm import decontamination, exact_dedup, near_dedup, packing, token_counts, token_store, url_filter
from netrecur.llm.encoders import encoder, public_path
from netrecur.llm.queries import ORACLE_SQL, QUERIES

DOCS = "doc_id bigint, text string, score string, keep_id int"
#: Nulls, blanks, ties, repeated rows, and extra columns whose names clash with results.
EDGE = [(5, "a  b\tc", "x", 1), (2, "a b c", None, 2), (2, "a b c", None, 2), (7, None, "y", None), (8, "", "y", None), (9, "   ", "z", 3), (10, "One\r\nword\x0bA B", None, 4), (None, "a b c", None, 5), (11, "lone", "q", 6), (12, "É" * 50000 + " x", None, 7)]


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(EDGE, DOCS)


def by_id(frame, *columns):
    return {r.doc_id: tuple(r[c] for c in columns) if len(columns) > 1 else r[columns[0]] for r in frame.collect()}


def oracle(sf, name):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con.execute(ORACLE_SQL[name]).df()


@pytest.mark.parametrize("name", ["op1_exact_dedup", "op4_url_filter"])
def test_sql_twins(spark, sf, name):
    ours, theirs = QUERIES[name](spark, sf).toPandas(), oracle(sf, name)
    columns = sorted(ours.columns)
    assert columns == sorted(theirs.columns)
    a, b = (f[columns].astype(str).sort_values(columns).reset_index(drop=True) for f in (ours, theirs))
    assert a.equals(b)


def test_exact_dedup_edges(spark, edge):
    found = exact_dedup.duplicate_groups(edge)
    assert found.count() == len(EDGE)
    groups = by_id(found, "keep_id", "group_size", "kept")
    assert groups[5] == (2, 4, False) and groups[2] == (2, 4, True) and groups[None] == (2, 4, False)
    assert groups[7] == (7, 2, True) and groups[8] == (7, 2, False) and groups[9] == (9, 1, True)
    kept = exact_dedup.drop_copies(edge)
    assert kept.columns == edge.columns and sorted(r.doc_id for r in kept.collect()) == [2, 7, 9, 10, 11, 12]
    assert exact_dedup.drop_copies(edge.limit(0)).count() == 0


def test_bloom_passes_lose_nothing_when_full(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), (F.col("id") % 1700).cast("string").alias("text"))
    found = exact_dedup.duplicate_groups(docs, bits_per_row=1)
    assert found.where("kept").count() == 1700 and found.agg(F.sum(F.col("group_size") - 1)).first()[0] == 2600


def shingles(text, size):
    words = (text or "").encode().lower().split()
    return {tuple(words[i : i + size]) for i in range(len(words) - size + 1)} if len(words) >= size else ({tuple(words)} if words else set())


def brute_components(docs, size, percent):
    sets = {i: shingles(t, size) for i, t in docs}
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            both = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), root(i)) for i in ids}


@pytest.mark.parametrize("size", [2, 5])
def test_near_dedup_against_brute_force(spark, size):
    rnd = random.Random(size)
    words = [f"w{i}" for i in range(200)]
    docs = [(i, " ".join(rnd.choice(words) for _ in range(rnd.choice([1, 3, 8, 40, 120])))) for i in range(60)]
    for i in range(60, 200):  # chains of small edits: links of links, at and around the threshold
        text = docs[rnd.randrange(len(docs))][1].split()
        for _ in range(rnd.choice([0, 1, 1, 2, 6])):
            text[rnd.randrange(len(text))] = rnd.choice(words)
        docs.append((i, "  ".join(text).upper() if rnd.random() < 0.3 else " ".join(text)))
    docs += [(300, None), (301, ""), (302, " \t"), (303, "solo"), (304, "Solo")]
    found = by_id(near_dedup.near_duplicates(spark.createDataFrame(docs, "doc_id bigint, text string"), size=size), "n_shingles", "component_id")
    assert found == brute_components(docs, size, 80)


def test_near_dedup_blocks_find_what_stars_miss(spark, monkeypatch):
    """One bucket of unlike groups: the second pass has to connect within blocks."""
    monkeypatch.setattr(near_dedup, "BLOCK", 4)
    rnd = random.Random(1)
    base = [f"w{i}" for i in range(100)]
    docs = []
    for i in range(40):
        text = list(base)
        for _ in range(rnd.randint(2, 7)):
            text[rnd.randrange(100)] = f"x{rnd.randrange(1000)}"
        docs.append((i, " ".join(text)))
    found = by_id(near_dedup.near_duplicates(spark.createDataFrame(docs, "doc_id bigint, text string"), size=2), "n_shingles", "component_id")
    assert found == brute_components(docs, 2, 80)


def test_near_dedup_edges(spark, edge):
    kept = near_dedup.drop_near_duplicates(edge)
    assert kept.columns == edge.columns
    assert {7, 8, 9, 10, 11, 12} <= {r.doc_id for r in kept.collect()}
    assert near_dedup.near_duplicates(edge.limit(0)).count() == 0


def test_bayes_bound_is_loose_enough():
    needed = near_dedup.fewest_matches(0.8, 1e-6)
    assert len(needed) == 5 and all(n < 0.8 * 40 * (i + 1) for i, n in enumerate(needed)) and needed[-1] > 100


def test_decontamination_against_brute_force(spark):
    pattern = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    rnd = random.Random(4)
    words = ["alpha", "Beta", "gamma7", "délta", "x"]
    text = lambda n: rnd.choice([" ", ", ", "_"]).join(rnd.choice(words) for _ in range(n))
    items = [(i, text(rnd.choice([1, 2, 5, 13, 14, 30]))) for i in range(1, 9)] + [(20, None), (21, "--"), (22, items_text := "alpha x"), (23, items_text)]
    docs = [(i, text(rnd.randint(0, 200)) + (items[i % 6][1] or "")) for i in range(60)] + [(100, None), (101, "")]
    for n in (None, 5):
        bench = spark.createDataFrame(items, "item_id bigint, text string") if n is None else spark.createDataFrame(items[n:], "item_id bigint, text string")
        found, names = decontamination.contamination(spark.createDataFrame(docs, "doc_id bigint, text string"), bench)
        got = {r.doc_id: (r[names[0]], r[names[1]], list(r[names[3]])) for r in found.collect()}
        low = lambda s: re.sub("[A-Z]", lambda m: m[0].lower(), s or "")
        windows = {}
        for item, t in items if n is None else items[n:]:
            w = pattern.findall(low(t))
            size = min(13, len(w))
            for s in range(len(w) - size + 1 if size else 0):
                windows.setdefault(tuple(w[s : s + size]), set()).add(str(item))
        for i, t in docs:
            w = pattern.findall(low(t))
            hit, seen = set(), set()
            for size in {len(k) for k in windows}:
                for s in range(len(w) - size + 1):
                    if tuple(w[s : s + size]) in windows:
                        hit |= set(range(s, s + size))
                        seen |= windows[tuple(w[s : s + size])]
            assert got[i] == (len(w), len(hit), sorted(seen))


def test_decontamination_edges(spark, edge, monkeypatch):
    none = spark.createDataFrame([], "item_id bigint, text string")
    assert decontamination.drop_contaminated(edge, none).count() == len(EDGE)
    bench = spark.createDataFrame([(1, "a b c"), (2, "lone"), (None, "one word")], "item_id bigint, text string")
    whole = sorted(map(str, decontamination.contamination(edge, bench)[0].collect()))
    monkeypatch.setattr(decontamination, "BLOCK_BYTES", 4)  # several blocks of patterns
    assert sorted(map(str, decontamination.contamination(edge, bench)[0].collect())) == whole
    kept = decontamination.drop_contaminated(edge, bench)
    assert kept.columns == edge.columns and sorted(r.doc_id for r in kept.collect()) == [7, 8, 9, 12]


def test_decontamination_in_pieces_and_blocks(spark, monkeypatch):
    """Items cut in pieces and searched block by block give the spans of one pass; a big benchmark stays small in memory."""
    rnd = random.Random(9)
    words = [f"w{i}" for i in range(40)]
    items = [(i, " ".join(rnd.choice(words) for _ in range(rnd.choice([3, 13, 200])))) for i in range(20)]
    docs = [(i, " ".join(rnd.choice(words) for _ in range(60)) + " " + items[i % 20][1][i % 7 :]) for i in range(40)]
    docs, bench = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    whole = sorted(map(str, decontamination.contamination(docs, bench)[0].collect()))
    monkeypatch.setattr(decontamination, "PIECE_WORDS", 5)
    assert sorted(map(str, decontamination.contamination(docs, bench)[0].collect())) == whole
    monkeypatch.setattr(decontamination, "BLOCK_BYTES", 4000)
    assert sorted(map(str, decontamination.contamination(docs, bench)[0].collect())) == whole
    text = " ".join(f"{rnd.randrange(10**6):x}" for _ in range(500_000)).encode()
    tables = decontamination.Patterns(13, [text], np.zeros(1, np.int64))
    assert sum(getattr(tables, n).nbytes for n in ("keys", "items", "begin", "end", "blocks", "shifts")) < 40 * 500_000


ODD = ["", "a", "The the THE", "don't", "é É ﬁ Σ ΑΣ ΑΣ.", "a\tb\r\n c", "  two  spaces ", "<|endoftext|> x", "你好 world", "x\u00a0y\u2003z", "\x1ca \x1f", "e\u0301 ok", "1234 5.6!!", "Straße!! naïve?", "\n\n", "(a)-b"]


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_cached_encoding_equals_the_library(name):
    own = encoder(public_path(name))
    rnd = random.Random(7)
    texts = ODD + ["".join(rnd.choice(ODD + [" ", "\n", "word", "Word,"]) for _ in range(rnd.randint(1, 12))) for _ in range(500)]
    expected = [np.array(e.ids, "<u4").tobytes() for e in own.tokenizer.encode_batch(texts, add_special_tokens=False)]
    assert own.encode([t.encode() for t in texts]) == expected


def test_token_store_round_trip(spark, edge, tmp_path):
    path = public_path("word_bpe_49k.json")
    folder = token_store.write_store(edge, path, 1, str(tmp_path / "store"))
    rows = token_store.read_store(spark, folder, keep_ids=True).orderBy("start").collect()
    tok = encoder(path).tokenizer
    start, expected = 0, []
    for key, text, *_ in sorted(EDGE, key=lambda r: (r[0] is not None, r[0] or 0)):
        ids = [*tok.encode(text or "", add_special_tokens=False).ids, 1]
        expected.append((key, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert [(r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in rows] == expected
    got = {r.key: bytes(r.ids) for r in token_store.fetch(spark, folder, [11, 5, 999]).collect()}
    assert got == {k: next(bytes(r.ids) for r in rows if r.doc_id == k) for k in (5, 11)}
    assert token_store.read_store(spark, token_store.write_store(edge.limit(0), path, 1)).count() == 0


def test_minimal_perfect_hash():
    keys = np.sort(np.random.default_rng(0).choice(10**9, 5000, replace=False)).astype(np.int64)
    seeds, slots, prints = token_store.build_index(keys)
    assert sorted(slots.tolist()) == list(range(5000))
    by_slot = np.empty_like(prints)
    by_slot[slots] = prints
    assert (token_store.look_up(keys, np.zeros(5000, np.int64), seeds, by_slot) == slots).all()
    assert (token_store.look_up(keys + 10**10, np.zeros(5000, np.int64), seeds, by_slot) < 0).mean() > 0.99


def test_packing(spark, edge):
    capacity, path = 64, public_path("byte_bpe_50k.json")
    rows = packing.pack(edge, path, 0, capacity).toPandas()
    tok = encoder(path).tokenizer
    for _, group in rows.groupby("sequence_id"):
        g = group.sort_values("offset")
        assert (g.offset == g.length.cumsum() - g.length).all() and g.length.sum() <= capacity
    whole = {r[0]: [*tok.encode(r[1] or "", add_special_tokens=False).ids, 0] for r in EDGE if r[0] != 2}
    for key, ids in whole.items():
        own = (rows[rows.doc_id == key] if key is not None else rows[rows.doc_id.isna()]).sort_values("piece")
        assert own.start.tolist() == (own.length.cumsum() - own.length).tolist() and own.length.iloc[1:].eq(capacity).all()
        assert b"".join(own.ids) == np.array(ids, "<u4").tobytes()
    assert packing.pack(edge.limit(0), path, 0).count() == 0


def test_local_search_runs_to_its_end():
    """No step is left that raises the sum of squared fills, unless no packing has fewer bins; every piece stays."""
    rnd = np.random.default_rng(5)
    for lengths in (rnd.integers(30, 90, 2000), rnd.integers(60, 128, 300), np.clip(np.exp(rnd.normal(3, 0.8, 3000)), 1, 128).astype(int)):
        histogram = {int(s): int(n) for s, n in zip(*np.unique(lengths, return_counts=True), strict=True)}
        first = packing.best_fit_decreasing(histogram, 128)
        before = sum(first.count.values())
        after = packing.local_search(first)
        held = {}
        for content, n in after.count.items():
            assert sum(s * k for s, k in content) <= 128
            for s, k in content:
                held[s] = held.get(s, 0) + k * n
        bins = sum(after.count.values())
        assert held == histogram and bins <= before
        if bins == -(-int(lengths.sum()) // 128):
            continue
        classes = [(c, 128 - after.room(c)) for c in after.count if after.room(c)]
        for one, f in classes:
            for two, g in classes:
                if one == two and after.count[one] == 1:
                    continue
                sizes = [s for s, _ in one]
                outs = [(s,) for s in sizes] + [(a, b) for i, a in enumerate(sizes) for b in sizes[i:] if a != b or dict(one)[a] > 1]
                for out in outs:
                    for back in [*([0] if len(out) == 1 else []), *(s for s, _ in two)]:
                        shift = sum(out) - back
                        assert not (0 < shift <= 128 - g and (g + shift) ** 2 + (f - shift) ** 2 > f * f + g * g)


def test_local_search_empties_bins():
    bins = packing.Bins(10)
    for content in (((6, 1),), ((4, 1), (3, 1)), ((3, 1),)):
        bins.add(content, 2)
    before = sum(bins.count.values())
    after = packing.local_search(bins)
    assert sum(after.count.values()) < before
    total = {}
    for content, n in after.count.items():
        assert sum(s * k for s, k in content) <= 10
        for s, k in content:
            total[s] = total.get(s, 0) + k * n
    assert total == {6: 2, 4: 2, 3: 4}


def test_token_counts_against_unshared_search(spark, sf):
    pieces = token_counts.vocabulary(public_path("piece_bpe_32k.model"))
    byte = min(pieces.values()) - token_counts.BYTE_PENALTY

    def brute(word):
        word, best = token_counts.WORD_MARK + word, [(0.0, 0)]
        for end in range(1, len(word) + 1):
            width = len(word[end - 1].encode())
            options = [(best[-1][0] + width * byte, -(best[-1][1] + width))]
            options += [(best[s][0] + pieces[word[s:end]], -(best[s][1] + 1)) for s in range(end) if word[s:end] in pieces]
            top = max(options)
            best.append((top[0], -top[1]))
        return best[-1][1]

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").limit(40)
    found, names = token_counts.count_tokens(docs, public_path("piece_bpe_32k.model"))
    for r in found.collect():
        assert (r[names[0]], r[names[1]]) == (len(r.text.split()), sum(map(brute, r.text.split())))
    trie = token_counts.PieceTrie(pieces)
    first = [trie[w] for w in ("spark", "sparkle", "spar", "你好", "x" * 300)]
    trie.forget()
    assert first == [trie[w] for w in ("spark", "sparkle", "spar", "你好", "x" * 300)] == [brute(w) for w in ("spark", "sparkle", "spar", "你好", "x" * 300)]


def test_token_counts_edges(spark, edge, monkeypatch):
    path = public_path("piece_bpe_32k.model")
    found, names = token_counts.count_tokens(edge, path)
    rows = found.collect()
    assert len(rows) == len(EDGE) and found.columns[: len(edge.columns)] == edge.columns
    got = {r.doc_id: (r[names[0]], r[names[1]]) for r in rows}
    assert got[7] == got[8] == got[9] == (0, 0) and got[2] == got[5] == got[None] and got[12][0] == 2
    clash = edge.withColumnsRenamed({"score": "n_words", "keep_id": "N_TOKENS"})
    again, other = token_counts.count_tokens(clash, path)
    assert not {n.lower() for n in other} & {c.lower() for c in clash.columns} and {r.doc_id: (r[other[0]], r[other[1]]) for r in again.collect()} == got
    assert token_counts.count_tokens(edge.limit(0), path)[0].count() == 0
    # Long words: the rolling window finds what the trie finds, and stores nothing.
    trie = token_counts.trie(path)
    rnd = random.Random(3)
    long = ["".join(rnd.choice(["the", "ing", "é", "x", "你", "able", "zq"]) for _ in range(n)) for n in (30, 100, 400)]
    monkeypatch.setattr(token_counts, "LONG_WORD", 10**9)
    trie.forget()
    stored = [trie[w] for w in long]
    monkeypatch.setattr(token_counts, "LONG_WORD", 5)
    trie.forget()
    assert [trie[w] for w in long] == stored and not trie.next and not len(trie)


def test_url_tree_of_any_depth_decides(spark):
    """Rules label some pages of a template; the purity decides the pages of it that no rule fits, seven segments down."""
    deep = "/a/b/c/d/e/f"
    rules = (("h.com/a/b/c/d/e/f/spam/x", "block"), ("h.com/a/b/c/d/e/f/good/x", "allow"))
    urls = [f"s://h.com{deep}/spam/{w}{i}" for w in ("x", "y") for i in range(30)] + [f"s://h.com{deep}/good/{w}{i}" for w in ("x", "y") for i in range(30)] + ["s://h.com" + "/deep" * 300, "s://h.com" + "/deep" * 300]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")
    got = {r.page_id: (r.rule, r.verdict, r.template) for r in url_filter.judge(pages, rules).collect()}
    assert len(got) == len(urls) and got[120] == got[121] == (None, "allow", "h.com" + "/deep" * 300)
    assert got[0] == (rules[0][0], "block", f"h.com{deep}/spam/x{{n}}") and got[30][0] is None
    urls = [f"s://h.com{deep}/{side}/{w}/{kind}" for side in ("spam", "good") for w in "abcdefghijklmnopqrstuvwxyz" for kind in "xy"]
    rules = tuple((f"h.com{deep}/{side}/{w}/x", verdict) for side, verdict in (("spam", "block"), ("good", "allow")) for w in "abcdefghijklmno")
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")
    judged = {r.page_id: (r.rule, r.verdict, r.template) for r in url_filter.judge(pages, rules).collect()}
    free = [judged[i] for i in range(len(urls)) if judged[i][0] is None and urls[i].endswith("/x")]
    assert len(free) == 22 and {v for _, v, t in free if "/spam/" in t} == {"block"} and {v for _, v, t in free if "/good/" in t} == {"allow"}


def test_url_rules_and_edges(spark):
    urls = ["https://a.example.com/en/1", "http://EXAMPLE.com/en/7x?q", "x://b.example.net/de/81#a", "x://net/de/1", "x://example.org/es/", "x://notcom/en/1", None, "no scheme/en/", "x://h?a/b", "://com/en/"]
    pages = spark.createDataFrame([(i, u, "e") for i, u in enumerate(urls)], "page_id bigint, url string, rule string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(pages).collect()}
    assert got[0] == ("a.example.com", "/en/1", "com/en/", "block") and got[1] == ("example.com", "/en/7x", "example.com/en/7", "allow")
    assert got[2][2:] == ("example.net/de/8", "block") and got[3][2:] == ("net/de/", "allow") and got[4][2:] == ("org/es/", "block")
    assert got[5][2] is None and got[6][:2] == ("", "") and got[7][:2] == ("", "") and got[8][:2] == ("h", "") and got[9][2] == "com/en/"
    assert url_filter.judge(pages.limit(0)).count() == 0


def test_url_templates_reject_by_purity(spark):
    rules = (("bad.com/x/", "block"), ("bad.com/y/", "allow"))
    # Six pages of every path: enough labelled ones to tell that the letters do not matter, and that x and y do.
    urls = [f"h://bad.com/{side}/{w}?{i}" for side in "xy" for w in "abcdefgh" for i in range(6)] + ["h://bad.com/z/a"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")
    got = {r.page_id: (r.verdict, r.template) for r in url_filter.judge(pages, rules).collect()}
    assert got[0] == ("block", "bad.com/x/~") and got[48] == ("allow", "bad.com/y/~") and got[96] == ("allow", "bad.com/z/a")


def test_digest_of_items(spark, sf):
    found = QUERIES["op9_decontamination"](spark, sf)
    clean = found.where("n_items = 0").first()
    assert clean.items_sha256 == hashlib.sha256(b"").hexdigest() and not clean.contaminated
