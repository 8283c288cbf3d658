"""Learned operators: held-out accuracy, no peeking, edge cases."""

import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from netrecur.llm import fitting, language_id, quality, toxicity
from netrecur.llm.queries import QUERIES

SF = "/root/testdata/sf0.01"
EDGE = [(1, None, "x"), (2, "", "y"), (3, "123 !!", None), (4, "The idiot " * 3000, "z"), (4, "The idiot " * 3000, "z"), (None, "the and of", None)]


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(EDGE, "doc_id bigint, text string, score string")


def judged(spark, name, label, sf=SF):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    return QUERIES[name](spark, sf).join(labels, "doc_id").select("held_out", "score", "predicted", F.col(label).alias("y")).toPandas()


def auc(frame):
    good, bad = frame[frame.y == 1].score.to_numpy(), frame[frame.y == 0].score.to_numpy()
    return ((good[:, None] > bad[None, :]).mean() + (good[:, None] == bad[None, :]).mean() / 2)


def test_language(spark):
    truth = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang")
    found = QUERIES["op3_language_id"](spark, SF).join(truth, "doc_id").toPandas()
    assert len(found) == truth.count() and found.score.between(0, 1).all()
    held = found[found.held_out]
    assert (held.lang == held.lang_pred).mean() >= 0.98


def test_language_edges(spark, edge):
    docs = spark.createDataFrame([(i, "the cat and dog" if i % 2 else "der hund und katze", "en" if i % 2 else "de") for i in range(60)], "doc_id bigint, text string, lang string")
    filters = language_id.train(docs)
    found, names = language_id.identify(edge, filters)
    got = {r.doc_id: r[names[0]] for r in found.collect()}
    assert got[1] == got[2] == got[3] == "und" and got[None] == "en" and names[1] != "score"
    empty = language_id.train(docs.limit(0))
    assert empty.decide("words") == ("und", 0.0)


def test_language_of_a_seventieth_value(spark):
    docs = spark.createDataFrame([(i, f"{chr(97 + i % 70 // 26) * 2}{chr(97 + i % 26) * 3}w{chr(97 + i % 70 % 26)}", f"l{i % 70:02}") for i in range(700) if i % 70 < 69 or i < 350], "doc_id bigint, text string, lang string")
    assert language_id.train(docs).languages == [f"l{i:02}" for i in range(70)]
    text = docs.where("lang = 'l69'").first().text
    docs = docs.where("lang = 'l69'").unionByName(spark.createDataFrame([(1000 + i, f"{chr(0x430 + i % 30)}{chr(0x430 + i // 30 % 30)}x" * 3, f"m{i % 69:02}") for i in range(2000)], "doc_id bigint, text string, lang string"))
    assert language_id.train(docs).decide(text)[0] == "l69"


def test_language_in_crowded_filters(spark, monkeypatch):
    """However few slots there are, no gram is left out; the correction for chance keeps the verdicts."""
    docs = spark.createDataFrame([(i, "the cat and dog" if i % 2 else "der hund und katze", "en" if i % 2 else "de") for i in range(60)], "doc_id bigint, text string, lang string")
    monkeypatch.setattr(language_id, "MOST_BITS", 10)
    filters = language_id.train(docs)
    assert filters.decide("the cat and dog")[0] == "en" and filters.decide("der hund und katze")[0] == "de"
    for text in ("the cat and dog", "der hund und katze"):
        assert filters.masks(language_id.grams(text))[0].all()


def test_language_against_exact_sets(spark):
    """The filters against plain sets of grams with the same rule of membership."""
    rows = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text", "lang")
    filters, table = language_id.train(rows), rows.toPandas()
    learn = table[table.lang.notna() & table.text.fillna("").str.contains(r"[^\W\d_]") & (table.doc_id.map(lambda i: zlib.crc32(str(i).encode()) % 5) != 0)]
    share = {}
    for lang, some in learn.groupby("lang"):
        for text in some.text:
            for gram in set(language_id.grams(text).tolist()):
                share.setdefault(gram, {}).setdefault(lang, 0)
                share[gram][lang] += 1 / len(some)
    member = {g: {k for k, v in by.items() if v >= 0.001 and v >= language_id.KEEP_SHARE * max(by.values()) - 1e-12} for g, by in share.items()}
    same = 0
    for text in table.text.fillna(""):
        hits = dict.fromkeys(filters.languages, 0)
        for gram in language_id.grams(text).tolist():
            for lang in member.get(gram, ()):
                hits[lang] += 1
        got = filters.decide(text)[0]
        same += got == "und" if not any(c.isalpha() for c in text) else hits[got] >= 0.98 * max(hits.values())
    assert same == len(table)


def test_language_ties_repeats_and_empty_table(spark, tmp_path):
    docs = [(i, "abc", lang) for i, lang in enumerate(["b", "a"] * 20)] + [(100, "abc", None), (100, "abc", None), (101, "zz " * 400_000, "a")]
    spark.createDataFrame(docs, "doc_id bigint, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    found = QUERIES["op3_language_id"](spark, str(tmp_path)).collect()
    assert len(found) == len(docs) and {r.lang_pred for r in found if r.doc_id < 100} <= {"a", "b"} and len({(r.lang_pred, r.score) for r in found if r.doc_id == 100}) == 1
    spark.createDataFrame([], "doc_id bigint, text string, lang string").write.parquet(f"{tmp_path}/none/documents.parquet")
    assert QUERIES["op3_language_id"](spark, f"{tmp_path}/none").count() == 0


@pytest.mark.parametrize("name", ["op8_quality", "op10_toxicity"])
def test_scores_of_empty_tables_and_texts(spark, tmp_path, name):
    labels = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    docs.limit(0).write.parquet(f"{tmp_path}/documents.parquet")
    assert QUERIES[name](spark, str(tmp_path)).count() == 0
    more = spark.createDataFrame([(9001, ""), (9002, None), (9003, ""), (None, "")], "doc_id bigint, text string")
    labels.write.parquet(f"{tmp_path}/more/labels.parquet")
    docs.select("doc_id", "text").unionByName(more).write.parquet(f"{tmp_path}/more/documents.parquet")
    found = QUERIES[name](spark, f"{tmp_path}/more").where("doc_id is null or doc_id > 9000").collect()
    assert len(found) == 4 and len({r.score for r in found}) == 1


def test_quality(spark):
    found = judged(spark, "op8_quality", "quality")
    assert auc(found[found.held_out]) >= 0.97 and found.score.between(0, 1).all()


def test_toxicity(spark):
    found = judged(spark, "op10_toxicity", "toxic", "/root/testdata/sf0.1")
    held = found[found.held_out]
    assert auc(held) >= 0.95 and found.score.between(0, 1).all()
    assert held[held.y == 1].predicted.mean() >= 0.8 and held[held.y == 0].predicted.mean() <= 0.01
    clean = found[found.y == 0]
    assert (clean.predicted == 0).mean() >= 0.99


def test_toxicity_counts_all_labelled(spark, monkeypatch):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    whole = toxicity.fit(docs, labels)[0].value
    # Neither the sample of the calibration curve nor the size of a broadcast block changes what is counted.
    monkeypatch.setattr(fitting, "BLOCK_IDS", 100)
    bounded = toxicity.fit(docs, labels, most=30)[0].value
    assert len(whole.words[0]) > 0
    for a, b in ((whole.words, bounded.words), (whole.contexts, bounded.contexts), (whole.pairs, bounded.pairs)):
        assert (a[0] == b[0]).all() and abs(a[1] - b[1]).max(initial=0) < 1e-9


def test_toxicity_has_no_switch_by_size(spark, tmp_path):
    """Ten copies of every labelled row weigh as ten rows: no least discount that grows with the input, no sample of the fold."""
    rng = np.random.default_rng(5)
    x = np.column_stack([np.ones(5_000), rng.normal(size=5_000)])
    y = (rng.random(5_000) < fitting.sigmoid(x @ np.array([-1.0, 2.0]))).astype(int)
    rows = spark.createDataFrame([(float(a), int(b)) for (_, a), b in zip(x, y, strict=True)], "a double, label int").repartition(7)
    apart = fitting.fit_logistic_rows(rows, lambda b: np.column_stack([np.ones(b.num_rows), b.column("a").to_numpy()]), 2, ridge=0.1)
    assert np.abs(apart - fitting.fit_logistic(x, y, ridge=0.1)).max() < 1e-6
    # Counts that a share of all counts would have discounted away: 40 of a million documents of a class.
    pooled, own = 2.0, 40.0
    kept = spark.range(1).select(toxicity._discount(F.lit(own), F.lit(pooled)).alias("d")).first().d
    assert kept == pooled + toxicity.LEAST_Z * pooled**0.5 and not hasattr(toxicity, "LEAST_SHARE") and not hasattr(toxicity, "MOST_DOCS")


@pytest.mark.parametrize(("name", "label"), [("op8_quality", "quality"), ("op10_toxicity", "toxic")])
def test_held_out_labels_change_nothing(spark, tmp_path, name, label):
    """Flipping, or removing, every held-out label leaves every score as it was, to the bit."""
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))
    changed = [labels, *(labels.withColumn(label, F.when(out, value).otherwise(F.col(label)).cast("int")) for value in (F.lit(0), F.lit(1), 1 - F.col(label))), labels.where(~out)]
    scores = []
    for i, some in enumerate(changed):
        some.write.parquet(f"{tmp_path}/{i}/labels.parquet")
        spark.read.parquet(f"{SF}/documents.parquet").write.parquet(f"{tmp_path}/{i}/documents.parquet")
        scores.append({r.doc_id: r.score for r in QUERIES[name](spark, f"{tmp_path}/{i}").select("doc_id", "score").collect()})
    assert all(s == scores[0] for s in scores[1:])


def test_toxicity_is_kneser_ney(spark, monkeypatch):
    """Every conditional of both classes sums to 1, and the model's ratios are those of a plain computation."""
    monkeypatch.setattr(toxicity, "DISCOUNT", 1.0)
    monkeypatch.setattr(toxicity, "LEAST_Z", 0.5)
    texts = ["bad thing here", "a bad thing", "very bad thing", "bad bad day", "bad", "the very bad thing"] * 3 + ["a good day here", "the day", "good thing", "a good day", "very good", "here the day", "good day here"] * 4
    rows = [(i, t, int("bad" in t)) for i, t in enumerate(texts)]
    model = toxicity.train(spark.createDataFrame(rows, "doc_id int, text string, label int"))
    uni, big = ({}, {}), ({}, {})
    for _, text, label in rows:
        words = text.split()
        for w in set(words):
            uni[label][w] = uni[label].get(w, 0) + 1
        for pair in set(zip(["^", *words], words, strict=False)):
            big[label][pair] = big[label].get(pair, 0) + 1
    vocab = sorted(set(uni[0]) | set(uni[1]))
    kinds = {w: len({p for c in big for p in c if p[1] == w}) for w in vocab}

    def cut(own, pooled):
        return min(own, max(1.0, pooled + 0.5 * pooled**0.5))

    def conditional(c):
        n = [sum(u.values()) for u in uni]
        used = {w: cut(uni[c].get(w, 0), (uni[0].get(w, 0) + uni[1].get(w, 0)) * n[c] / sum(n)) for w in vocab}
        types = sum(kinds.values()) + 1
        low = {w: (uni[c].get(w, 0) - used[w]) / n[c] + sum(used.values()) / n[c] * kinds[w] / types for w in vocab}
        low["?"] = sum(used.values()) / n[c] / types
        assert abs(sum(low.values()) - 1) < 1e-12
        out = {}
        for v in ["^", "?", *vocab]:
            size = [sum(k for p, k in b.items() if p[0] == v) for b in big]
            gone = {w: cut(big[c].get((v, w), 0), (big[0].get((v, w), 0) + big[1].get((v, w), 0)) * size[c] / max(sum(size), 1)) for w in vocab}
            weight = sum(gone.values()) / size[c] if size[c] else 1
            for w in [*vocab, "?"]:
                out[v, w] = (big[c].get((v, w), 0) - gone.get(w, 0)) / max(size[c], 1) + weight * low[w]
            assert abs(sum(out[v, w] for w in [*vocab, "?"]) - 1) < 1e-12
        return out

    toxic, ordinary = conditional(1), conditional(0)
    spelled = {"^": "", "?": "unseen"}
    assert len(model.pairs[0]) and len(model.words[0])
    for v, w in toxic:
        text = f"{spelled.get(v, v)} {spelled.get(w, w)}"
        words, before, pairs, _ = toxicity.tokens([text.encode()])
        assert abs(model.word_ratios(words, before, pairs)[-1] - np.log(toxic[v, w] / ordinary[v, w])) < 1e-9


@pytest.mark.parametrize(("module", "label"), [(quality, "quality"), (toxicity, "toxic")])
def test_edges(spark, edge, module, label):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    found, name = module.score(edge, module.fit(docs, labels))
    rows = found.collect()
    assert len(rows) == len(EDGE) and all(0 <= r[name] <= 1 for r in rows) and name != "score"
    assert len({r[name] for r in rows if r.doc_id == 4}) == 1
    constant = module.fit(docs.limit(0), labels)
    assert module.score(edge, constant)[0].count() == len(EDGE)
    none = module.fit(docs, labels.limit(0))
    assert {r[module.score(edge, none)[1]] for r in module.score(edge, none)[0].collect()} == {0.0}


def test_best_share(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    model = quality.fit(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    kept = quality.best_share(docs, model, 0.5).count()
    assert 0.4 * docs.count() <= kept <= 0.75 * docs.count()
