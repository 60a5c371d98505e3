"""Operators that learn, by held-out accuracy and defined odd cases; mixing against SQL; the pipeline's stages."""

import math
import random
from collections import Counter

import duckdb
from geosig import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from geosig.llm import language_id, mixing, quality_model, quality_rules, queries

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in ("documents", "labels"):
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def test_language_id(spark, docs_of, odd_texts):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    both = queries.op1_language_id(spark, SF).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out and lang is not null")
    right, n = both.agg(F.count_if(F.col("lang") == F.col("lang_pred")), F.count(F.lit(1))).first()
    assert right >= 0.99 * n
    profiles = language_id.train_profiles(docs)
    rows = {r["doc_id"]: r for r in language_id.identify(docs_of(odd_texts), profiles).collect()}
    assert all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 for i in (0, 1, 2)) and all(0 <= r["score"] <= 1 for r in rows.values())
    assert language_id.train_profiles(docs.limit(0)) == {}
    assert {r["lang_pred"] for r in language_id.identify(docs_of(["abc"]), {}).collect()} == {"und"}


def test_language_id_is_the_plain_method(spark, docs_of):
    """Profiles and out-of-place distances counted with dictionaries give the same prediction and score."""
    rows = [(t, g) for t, g in (("the old cat and the old dog sat there all day", "en"), ("der alte Hund und die alte Katze lagen dort", "de"), ("le vieux chat et le vieux chien dorment la", "fr"))] * 2
    rng = random.Random(2)
    texts = [" ".join(rng.sample(rows[i % 3][0].split(), 5)) + (" Ünder 12" if i % 2 else "!") for i in range(12)]

    def ranks(some, top):
        n = Counter()
        for text in some:
            for word in "".join(c if c.isalpha() else " " for c in text.lower()).split():
                marked = "\x01" + word + "\x01"
                n.update(g for k in (1, 2, 3, 4) for i in range(len(marked) - k + 1) if (g := marked[i : i + k]) != "\x01")
        code = lambda g: sum(ord(c) << 16 * (len(g) - 1 - i) for i, c in enumerate(g))
        return [g for g, _ in sorted(n.items(), key=lambda x: (-x[1], code(x[0])))][:top]

    docs = docs_of([t for t, _ in rows], [g for _, g in rows])
    known = {g: ranks([t for t, x in rows if x == g], 60) for g in ("de", "en", "fr")}
    got = language_id.identify(docs_of(texts), language_id.train_profiles(docs, 60), 60).orderBy("doc_id").collect()
    for text, r in zip(texts, got, strict=True):
        mine = ranks([text], 60)
        away = {g: sum(abs(i - p.index(x)) if x in p else 60 for i, x in enumerate(mine)) for g, p in known.items()}
        best = min(away, key=lambda g: (away[g], g))
        assert r["lang_pred"] == best and r["score"] == pytest.approx(1 - away[best] / (60 * len(mine)))
    gothic, low = "\U00010330\U00010331\U00010332", "\u0330\u0331\u0332abc"  # the same last 16 bits
    assert not set(language_id.gram_codes(language_id.marked_letters(gothic)).tolist()) & set(language_id.gram_codes(language_id.marked_letters(chr(0x0391) + low)).tolist())


ODD_IDS = [(None, "some words of text that repeat and repeat"), (None, None), (3, "some words of text that repeat and repeat"), (3, "some words of text that repeat and repeat"), (3, ""), (4, None)]


@pytest.mark.parametrize("name", ["op1", "op2", "op3", "op5", "op6", "op7", "op9", "op10"])
def test_odd_ids_repeated_rows_and_empty_tables(spark, name):
    """One row a row, null and repeated ids and all; none of none."""
    from geosig.llm import decontaminate, edit_counts, jaccard_join, substring_dedup

    kind = "doc_id long, text string, lang string, source string, doc_id_ long, n_words long"
    docs = spark.createDataFrame([(i, t, "en", "s1", 1, 2) for i, t in ODD_IDS], kind).repartition(2)
    labels = spark.createDataFrame([(3, 1, 0), (3, 1, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    items = spark.createDataFrame([("a", "words of text that"), (None, None)], "item_id string, text string")
    run = {
        "op1": lambda d: language_id.identify(d, language_id.train_profiles(d)),
        "op2": lambda d: quality_model.classify(d, labels),
        "op3": substring_dedup.remove_repeats,
        "op5": jaccard_join.jaccard_components,
        "op6": quality_rules.quality_rules,
        "op7": lambda d: mixing.mix_sources(d, mixing.Mixture(percent=400, max_epochs=1)),
        "op9": lambda d: edit_counts.apply_edits(edit_counts.build_trees(d.select("doc_id", "text", edit_counts.revision()), P.path("byte_bpe_50k.json"), P.PATTERN), P.path("byte_bpe_50k.json"), P.PATTERN),
        "op10": lambda d: decontaminate.contamination(d, items),
    }[name]
    got = sorted(str(r["doc_id"]) for r in run(docs).collect())
    assert got == (["3", "3", "None"] if name == "op7" else ["3", "3", "3", "4", "None", "None"])
    assert run(docs.limit(0)).count() == 0


def test_quality_model(spark, docs_of, odd_texts):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    rows = quality_model.classify(docs, labels).join(labels, "doc_id").groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("kept"))
    kept = {r["quality"]: r["kept"] for r in rows.collect()}
    assert kept[1] > 0.98 and kept[0] < 0.4
    odd = {r["doc_id"]: r for r in quality_model.classify(docs_of(odd_texts), labels.limit(0)).collect()}
    assert all(r["kept"] for r in odd.values()) and odd[0]["perplexity"] is None
    joined = {r["doc_id"]: r["kept"] for r in quality_model.classify(docs, labels).collect()}
    was, quality_model.MOST_TRUSTED_SENT = quality_model.MOST_TRUSTED_SENT, 0
    assert {r["doc_id"]: r["kept"] for r in quality_model.classify(docs, labels).collect()} == joined
    quality_model.MOST_TRUSTED_SENT = was
    # models in passes of few n-grams, each over its languages' documents, judge as all at once
    rows, sent = quality_model.with_trust(docs, labels)
    table, passes = quality_model.surprisal_tables(rows, sent, 1000)
    assert len(passes) == 5 and passes[-1] == [""]
    apart = quality_model.scores(rows, sent, (table, passes))
    whole = quality_model.scores(rows, sent, (table, [[x for p in passes for x in p]]))
    key = lambda df: sorted((r["doc_id"], r["model"], r["n_grams"], round(r["surprisal"], 6)) for r in df.collect())
    assert key(apart) == key(whole)
    good = quality_model.keep_good(docs, labels)
    assert good.columns == docs.columns and {r["doc_id"] for r in good.select("doc_id").collect()} == {d for d, k in joined.items() if k}


def test_quality_limit_is_the_held_out_quantile(spark):
    """Of each language that has enough text, whatever its spread; of all together for the others; short texts are judged too."""
    rows = [(i, "en", "en", 10, 10 * (1 + i / 1e4), True) for i in range(99)] + [(200 + i, "de", "de", 10, 20.0, True) for i in range(3)] + [(300, "en", "en", 10, 11.0, False), (301, "en", "en", 10, 10.05, False), (302, "de", "de", 10, 20.0, False), (303, "en", "en", 0, 0.0, False)]
    scored = spark.createDataFrame(rows, quality_model.SCORED)
    known = quality_model.limits(scored)
    assert known == {"en": pytest.approx(1.0097), "": pytest.approx(2.0)}
    kept = {r["doc_id"]: r["kept"] for r in scored.select("doc_id", quality_model._verdict(known)[2].alias("kept")).collect()}
    assert [kept[i] for i in (97, 98, 300, 301, 302, 303)] == [True, False, False, True, True, True]


def test_probabilities_sum_to_one(spark):
    """Of all continuations of a seen context."""
    size = quality_model.CLASSES
    rows = [("en", ((1 * size + 2) * size + 3) * size + w, c) for w, c in ((4, 3), (5, 1), (6, 2))] + [("en", ((2 * size + 2) * size + 3) * size + 7, 1)]
    rows += [("en", ((1 * size + 2) * size + 3) * size + w, 0) for w in range(size) if w not in (4, 5, 6)]
    p = quality_model.probabilities(spark.createDataFrame(rows, "lang string, gram int, c long"))
    total = p.filter((F.col("gram") / size).cast("int") == (1 * size + 2) * size + 3).agg(F.sum("p")).first()[0]
    assert total == pytest.approx(1)


def test_distribution_rules_are_the_plain_method(spark, docs_of):
    """References and both distances with dictionaries; the same whatever the partitions; no word of the limit's share is lost."""
    rng = random.Random(8)
    langs = ["en", "de", None]
    texts = [" ".join(rng.choice(["alpha", "Beta", "gamma", "x1", "Ünd", "zeta!"]) + (f" w{rng.randrange(400)}," if rng.random() < 0.5 else "") for _ in range(rng.randrange(45, 120))) for _ in range(40)]
    docs = docs_of(texts, [langs[i % 3] for i in range(40)])
    kind = lambda c: 8 if ord(c) > 127 else 0 if c.islower() else 1 if c.isupper() else 2 if c.isdigit() else 3 if c in " \t" else 4 if c in "\r\n" else 5 if c in ".,;:" else 6 if c in "!?'\"()-" else 7 if 32 < ord(c) < 127 else 9
    word = lambda t: "".join(c.lower() if "A" <= c <= "Z" else c if c.isascii() and c.isalnum() or ord(c) > 127 else " " for c in t).split()

    def distance(p, q):
        p, q = ({k: v / sum(x.values()) for k, v in x.items()} for x in (p, q))
        m = {k: (p.get(k, 0) + q.get(k, 0)) / 2 for k in p | q}
        part = lambda x: sum(v * math.log2(v / m[k]) for k, v in x.items() if v)
        return math.sqrt(max((part(p) + part(q)) / 2, 0))

    known = {}
    for lang in ("en", "de", ""):
        mine = [t for i, t in enumerate(texts) if lang in ("", langs[i % 3])]
        n = Counter(w for t in mine for w in word(t))
        common = {w for w, k in n.items() if k >= quality_rules.COMMON * sum(n.values())}
        known[lang] = Counter(kind(c) for t in mine for c in t), common, Counter(w if w in common else "" for t in mine for w in word(t))
    for parts in (1, 13):
        for r in quality_rules.quality_rules(docs.repartition(parts)).collect():
            chars, common, words_ = known[langs[r["doc_id"] % 3] or ""]
            t = texts[r["doc_id"]]
            assert r["char_distance"] == pytest.approx(distance(Counter(map(kind, t)), chars), abs=1e-9)
            assert r["word_distance"] == pytest.approx(distance(Counter(w if w in common else "" for w in word(t)), words_), abs=1e-9)
    thin = docs_of([" ".join([f"u{i}x{k}" for k in range(60)] + (["rare"] if i % 6 == 0 else [])) for i in range(600)], ["en"] * 600)
    assert all(len(quality_rules.references(thin.repartition(n)).words["en"][0]) == 1 for n in (1, 50))


def test_mixing(spark, duck, docs_of, odd_texts):
    got = mixing.mix_sources(spark.read.parquet(f"{SF}/documents.parquet")).toPandas().sort_values("doc_id").reset_index(drop=True)
    want = duck.sql(mixing.mix_sql()).df().sort_values("doc_id").reset_index(drop=True)
    assert got.equals(want[got.columns])
    docs = docs_of(odd_texts, langs=[None, "en"] * 6, source=None)
    out = mixing.take_mixture(docs, mixing.Mixture(percent=400, max_epochs=3))
    assert out.columns == docs.columns and out.count() == 3 * sum(bool((t or "").split()) for t in odd_texts)
    assert mixing.mix_sources(docs.limit(0)).count() == 0


def test_shortages_go_to_siblings_first(spark):
    leaves = spark.createDataFrame([("a", "x", "s1", 10, 1), ("a", "x", "s2", 1000, 1), ("b", "y", "s3", 1000, 1)], "domain string, lang string, source string, tokens long, docs long")
    given = {r["source"]: r["given"] for r in mixing.leaf_budgets(leaves, mixing.Mixture(domains={}, langs={}, percent=50, max_epochs=1)).collect()}
    assert given == {"s1": 10, "s2": 492, "s3": 502}


def test_plan_of_mixing_is_native(spark):
    plan = mixing.mix_sources(spark.read.parquet(f"{SF}/documents.parquet"))._jdf.queryExecution().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Pandas"))


def test_pipeline(spark, duck):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    clean = {r[0] for r in duck.sql("select doc_id from documents join labels using (doc_id) where quality = 1 and toxic = 0").fetchall()}
    seen = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, seen, SF)
        assert after.columns == docs.columns
        if name == "quality classifier":
            kept = {r["doc_id"] for r in after.select("doc_id").collect()}
            assert len(clean & kept) >= 0.98 * len(clean)
        seen = corpus_pipeline.cut(after, "stage")
        assert seen.count() > 0
    n = seen.count()
    assert corpus_pipeline.STAGES[-1][1](spark, seen, SF).count() == n


def test_quality_model_is_the_plain_method(spark, docs_of):
    """Kneser-Ney over the texts' own bytes, with dictionaries: letters that look or sound alike are different ones."""
    words = ["alte", "Älte", "ALTE", "alté", "漢字", "漢宇", "\U00010330", "dog", "dig", "x1"]
    rng = random.Random(5)
    texts = [" ".join(rng.choice(words) for _ in range(rng.randrange(1, 30))) for _ in range(60)]
    docs = docs_of(texts).repartition(3)
    labels = spark.createDataFrame([(i, 1, 0) for i in range(40)], "doc_id long, quality int, toxic int")
    trains = lambda i: i < 40 and (i * 0x9E3779B97F4A7C15 % 2**64) >> 62 != 0
    k, c = quality_model.ORDER, Counter()
    runs = lambda t: [t.encode()[i : i + k] for i in range(len(t.encode()) - k + 1)]
    for i, t in enumerate(texts):
        c.update(runs(t) if trains(i) else [])
    levels = {k: c}
    for j in range(k - 1, 0, -1):
        levels[j] = Counter(g[1:] for g in levels[j + 1])
    sums = {}
    for j, types in levels.items():
        n = Counter(types.values())
        y = n[1] / (n[1] + 2 * n[2]) if n[1] + 2 * n[2] else 0
        d = [max(0.05 * i, min(0.95 * i, i - (i + 1) * y * n[i + 1] / n[i] if n[i] and n[1] else 0.5 * i)) for i in (1, 2, 3)]
        by = {}
        for g, x in types.items():
            total, left = by.get(g[:-1], (0, 0.0))
            by[g[:-1]] = total + x, left + d[min(x, 3) - 1]
        sums[j] = d, by

    def p(g):
        if not g:
            return 1 / 256
        d, by = sums[len(g)]
        total, left = by.get(g[:-1], (0, 0))
        x = levels[len(g)][g]
        return ((x - d[min(x, 3) - 1] if x else 0) + left * p(g[1:])) / total if total else p(g[1:])

    got = {r["doc_id"]: r for r in quality_model.classify(docs, labels).collect()}
    for i, t in enumerate(texts):
        s = [-math.log(p(g)) for g in runs(t)]
        assert got[i]["n_grams"] == len(s)
        assert got[i]["perplexity"] == (pytest.approx(math.exp(sum(s) / len(s)), rel=1e-4) if s else None)
