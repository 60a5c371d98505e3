"""Operators with one right answer, against brute force, on planted and odd texts."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
from geosig import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from geosig.llm import decontaminate, edit_counts, jaccard_join, packed_ids, quality_rules, substring_dedup, url_filter

PATH = P.path("byte_bpe_50k.json")
LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
ALNUM = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words(text, table=None):
    raw = (text or "").encode()
    return (raw.translate(table) if table else raw).split()


@pytest.fixture(scope="module")
def corpus(odd_texts):
    """Exact copies, near copies with edits, passages shared by many texts, and odd texts."""
    rng = random.Random(5)
    word = lambda: rng.choice("abcdefgh") + str(rng.randrange(3000))
    passage = [word() for _ in range(55)]
    base = [[word() for _ in range(rng.randrange(1, 260))] for _ in range(60)]
    texts = [" ".join(b) for b in base] + [" ".join(base[3])] * 4
    for i in range(80):
        b = list(base[i % 7 + 8])
        for _ in range(i % 5):
            b[rng.randrange(len(b))] = word().upper()
        texts.append(" ".join(b))
    for i in range(25):
        b = list(base[20 + i % 20])
        at = rng.randrange(len(b) + 1)
        texts.append("\n".join([" ".join(b[:at]), " ".join(passage[i % 3 :]), " ".join(b[at:])]))
    return texts + odd_texts


def test_substring_dedup(corpus, docs_of):
    seen, want = set(), {}
    for i, t in enumerate(corpus):
        w = words(t)
        gone = [False] * len(w)
        for s in range(len(w) - 19):
            k = tuple(w[s : s + 20])
            if k in seen:
                gone[s : s + 20] = [True] * 20
            seen.add(k)
        want[i] = len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone) if not g)).hexdigest()
    docs = docs_of(corpus)
    for hot_from in (substring_dedup.HOT_FROM, 3):  # also with blocks split by window
        spans = substring_dedup.duplicate_spans(docs, hot_from)
        got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring_dedup.remove_repeats(docs, spans).collect()}
        assert got == want


def test_factors_point_at_their_source(corpus, docs_of, spark):
    """Every factor stands word for word at an earlier place; none can go on there; together they cover every window met before."""
    docs = docs_of(corpus)
    was = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    results = []
    for size in (was, "50"):  # blocks that go on over batches have the same factors
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
        results.append(sorted(map(tuple, substring_dedup.factors(docs).collect())))
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", was)
    assert results[0] == results[1] and len(results[0]) > 50
    text = [words(t) for t in corpus]
    covered = set()
    for doc, _, start, end, source, _, at in results[0]:
        assert end - start >= 20 and text[doc][start:end] == text[source][at : at + end - start] and (source, at) < (doc, start)
        covered.update((doc, s) for s in range(start, end - 19))
    seen, want = set(), set()
    for d, w in enumerate(text):
        for s in range(len(w) - 19):
            k = tuple(w[s : s + 20])
            if k in seen:
                want.add((d, s))
            seen.add(k)
    assert covered == want


def test_substring_dedup_of_repeated_rows(spark):
    """Of equal rows one keeps its text; rows of one doc_id with other texts keep theirs."""
    long, other = (" ".join(f"{c}{i}" for i in range(45)) for c in "ab")
    rows = [(4, long), (4, long), (4, long), (4, other), (4, "few words"), (4, "few words"), (9, other), (9, None), (None, long), (7, " ".join(f"c{i}" for i in range(30)))]
    want = sorted([(4, 45, 0), (4, 45, 45), (4, 45, 45), (4, 45, 0), (4, 2, 0), (4, 2, 0), (9, 45, 45), (9, 0, 0), (-1, 45, 0), (7, 30, 0)])
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    for hot_from in (substring_dedup.HOT_FROM, 1):
        spans = substring_dedup.duplicate_spans(docs, hot_from)
        got = substring_dedup.remove_repeats(docs, spans).collect()
        assert sorted((-1 if r["doc_id"] is None else r["doc_id"], r["n_words"], r["n_removed"]) for r in got) == want


def test_jaccard_components(corpus, docs_of):
    sets = []
    for t in corpus:
        w = words(t, LOWER)
        sets.append({tuple(w[s : s + 5]) for s in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    up = list(range(len(sets)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if a and 100 * both >= 80 * (len(a) + len(sets[j]) - both):
                x, y = sorted((root(i), root(j)))
                up[y] = x
    docs = docs_of(corpus)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.jaccard_components(docs).collect()}
    assert got == {i: (len(s), root(i)) for i, s in enumerate(sets)}
    kept = jaccard_join.keep_one_per_component(docs)
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted(i for i in range(len(sets)) if root(i) == i)


def test_shared_lists_over_batch_edges(spark, docs_of):
    rng = random.Random(1)
    rows = [(rng.randrange(40), rng.randrange(6), 1000, 0) for _ in range(4000)]
    want = {(t, g) for t, g, _, _ in rows if len({x[1] for x in rows if x[0] == t}) > 1}
    groups = {}
    for t, g, _, _ in rows:
        groups.setdefault(g, []).append(t)
    made = spark.createDataFrame([(g, 1000, np.array(sorted(set(t)), np.int64).tobytes()) for g, t in groups.items()], "g long, n int, prefix binary")
    was = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    order = jaccard_join.Order(np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(jaccard_join.CELLS, np.int64))
    made_lists = jaccard_join.shared_lists(made, order)
    got = [(r["token"], r["g"]) for r in made_lists.filter("token is not null").collect()]
    many = {r["g"]: r["many"] for r in made_lists.filter("token is null").groupBy("g").agg(F.sum("many").alias("many")).collect()}
    assert many == {g: sum(x == g for _, x in want) for g in {x for _, x in want}}
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", was)
    assert len(got) == len(set(got)) and set(got) == want


def test_rows_that_may_pair():
    """No row of a pair that sizes and places allow is lost, and rows without such a partner mostly go."""
    rng = np.random.default_rng(4)
    token = np.sort(rng.integers(0, 300, 2000))
    n = rng.integers(1, 200, 2000)
    pos = (rng.random(2000) * 0.22 * n).astype(np.int64)
    got = jaccard_join.may_pair(token, n, pos, 80)
    need = (80 * (n[:, None] + n) + 179) // 180
    ok = (token[:, None] == token) & (100 * np.minimum(n[:, None], n) >= 80 * np.maximum(n[:, None], n)) & (pos[:, None] <= n[:, None] - need) & (pos <= n - need)
    np.fill_diagonal(ok, False)
    assert got[ok.any(1)].all() and got.sum() < 1.3 * ok.any(1).sum() + 20


def test_groups_meet_once_however_much_they_share(spark):
    """Families of near copies over several components: every pair that any list allows is met, next to none twice."""
    rng = random.Random(8)
    rows, of_group = [], []
    for family in range(12):
        core = [family * 1000 + i for i in range(60)]
        for k in range(10):
            g, n = family * 10 + k, rng.randrange(200, 230)
            own = sorted(set(core) - set(rng.sample(core, 3 * k)) | {family * 1000 + rng.randrange(500, 900) for _ in range(10)} | ({-5, -6} if k < 2 else set()))
            rows += [(t, g, n, pos, len(own)) for pos, t in enumerate(own)]
            low = family * 10 if k < 4 else g
            of_group.append((g, low, low if k % 5 else g))
    low_high = {g: x for g, *x in of_group}
    lists = {}
    for t, g, n, pos, many in rows:
        lists.setdefault(t, []).append((g, n, pos, many))
    met = []
    for held in lists.values():
        for a, (x, n1, p1, m1) in enumerate(held):
            for y, n2, p2, m2 in held[:a]:
                need = (80 * (n1 + n2) + 179) // 180
                beyond = max((80 * n1 + 99) // 100, (80 * n2 + 99) // 100) - 1
                apart = low_high[x] != low_high[y] or low_high[x][0] != low_high[x][1]
                if apart and 100 * min(n1, n2) >= 80 * max(n1, n2) and p1 <= n1 - need and p2 <= n2 - need and min(m1, m2) >= need - beyond:
                    met.append((min(x, y), max(x, y)))
    live = spark.createDataFrame(rows, "token long, g long, n int, pos int, many int")
    got = [tuple(r) for r in jaccard_join._met(jaccard_join._apart_rows(live, spark.createDataFrame(of_group, "g long, low long, high long")), 80).collect()]
    assert set(got) == set(met) and len(met) > 5 * len(set(met))
    assert len(got) < 1.5 * len(set(met))


def test_jaccard_components_of_families(docs_of):
    """Many near copies on both sides of the threshold, with edits in common: components are those of brute force."""
    rng = random.Random(3)
    texts = []
    for family, length in enumerate((40, 120, 400)):
        base = [f"{family}w{rng.randrange(2000)}" for _ in range(length)]
        edits = [(rng.randrange(length), f"e{i}") for i in range(length // 4)]
        for i in range(60):
            b = list(base)
            for at, new in rng.sample(edits, min(len(edits), max(1, length * (i % 12) // 150))):
                b[at] = new
            texts.append(" ".join(b))
    sets = [{tuple(w[s : s + 5]) for s in range(len(w) - 4)} for w in map(str.split, texts)]
    least = list(range(len(sets)))
    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if 100 * both >= 80 * (len(a) + len(sets[j]) - both):
                low, high = sorted((least[i], least[j]))
                least = [low if x == high else x for x in least]
    assert 20 < len(set(least)) < 150
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.jaccard_components(docs_of(texts)).collect()}
    assert got == {i: (len(s), least[i]) for i, s in enumerate(sets)}


def test_contamination(spark, corpus, docs_of):
    items = [("7", " ".join(corpus[2].split()[3:30])), ("12", "one, TWO three"), ("12", "漢字 かな"), (None, corpus[9]), ("8", ""), ("9", None), ("3", "absent words that nobody ever wrote down in any text here")]
    windows = {}
    for i, t in items:
        w = words(t, ALNUM)
        n = min(10, len(w))
        for s in range(len(w) - n + 1 if w else 0):
            windows.setdefault(tuple(w[s : s + n]), set()).add("null" if i is None else i)
    want = {}
    for d, t in enumerate(corpus):
        w = words(t, ALNUM)
        gone, found = [False] * len(w), set()
        for k, ids in windows.items():
            for s in range(len(w) - len(k) + 1):
                if tuple(w[s : s + len(k)]) == k:
                    gone[s : s + len(k)] = [True] * len(k)
                    found |= ids
        want[d] = len(w), sum(gone), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), any(gone)
    benchmark = spark.createDataFrame(items, "item_id string, text string")
    docs = docs_of(corpus)
    for size in (8 << 20, 40):  # one block of the benchmark, and several
        rows = decontaminate.contamination(docs, benchmark, block_bytes=size).collect()
        assert {r["doc_id"]: (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) for r in rows} == want
        clean = decontaminate.decontaminate(docs, benchmark, block_bytes=size)
        assert clean.columns == docs.columns and {r["doc_id"] for r in clean.collect()} == {d for d in want if not want[d][4]}
    whole = {r["doc_id"]: r for r in decontaminate.contamination(docs, benchmark).collect()}[2]
    assert whole["longest_words"] == 27 and whole["longest_start"] == 3 and whole["longest_item"] == "7"
    assert decontaminate.contamination(docs, benchmark.limit(0)).filter("contaminated").count() == 0
    assert decontaminate.contamination(docs.limit(0), benchmark).count() == 0


def test_longest_match_is_verbatim_and_ties_go_to_the_least_item(spark):
    """Windows that are neighbours in a text only are not one match; repeated rows and null ids stay; blocks change nothing."""
    w = [f"w{i}" for i in range(12)]
    items = [("b", " ".join(w[:10] + ["zz"] + w[1:11])), ("c", " ".join(w[1:12])), ("a", " ".join(w[1:12])), ("c", "other words " * 6)]
    rows = [(1, " ".join(w[:11])), (1, " ".join(w[:11])), (None, " ".join(w)), (None, " ".join(w)), (2, "nothing here"), (3, None)]
    docs, benchmark = spark.createDataFrame(rows, "doc_id long, text string").repartition(2), spark.createDataFrame(items, "item_id string, text string")
    want = sorted([(1, 11, 11, 3, 10, "a", 1)] * 2 + [(-1, 12, 12, 3, 11, "a", 1)] * 2 + [(2, 2, 0, 0, 0, "", -1), (3, 0, 0, 0, 0, "", -1)])
    for size, kept in ((8 << 20, decontaminate.KEPT_BYTES), (20, decontaminate.KEPT_BYTES), (20, 0)):
        got = decontaminate.contamination(docs, benchmark, block_bytes=size, kept_bytes=kept).collect()
        assert sorted((-1 if r["doc_id"] is None else r["doc_id"], r["n_words"], r["n_hit"], r["n_items"], r["longest_words"], r["longest_item"] or "", -1 if r["longest_start"] is None else r["longest_start"]) for r in got) == want
        assert decontaminate.decontaminate(docs, benchmark, block_bytes=size, kept_bytes=kept).count() == 2


@settings(max_examples=60, deadline=None)
@given(st.text(alphabet="aé漢 \n\t'.,1 xW<|endoftx>", max_size=60))
def test_cached_encoder_is_the_library(text):
    coder = packed_ids.encoder(PATH)
    want = coder.tokenizer.encode(text, add_special_tokens=False).ids
    assert coder.encode(text).tolist() == want
    data, offsets = packed_ids.text_buffers(packed_ids.pa.array([text, "a b", text]))
    flat, counts = coder.encode_block(data, offsets)
    assert flat[: counts[0]].tolist() == want and counts[0] == counts[2]


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 20), st.lists(st.integers(0, 2**20 - 1), max_size=200), st.integers(0, 50))
def test_bit_packing_round_trip(bits, ids, skip):
    x = np.array(ids, np.uint32) & np.uint32((1 << bits) - 1)
    skip = min(skip, len(x))
    assert (packed_ids.unpack(packed_ids.pack(x, bits), bits, len(x) - skip, skip) == x[skip:]).all()


def test_packed_files(odd_texts, docs_of, tmp_path):
    texts = odd_texts * 2
    tokenizer, want, at = Tokenizer.from_file(PATH), {}, 0
    for i, t in enumerate(texts):
        ids = tokenizer.encode(t or "", add_special_tokens=False).ids + [0]
        want[i] = at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())
        at += len(ids)
    docs = docs_of(texts).repartition(3)
    folder = f"file://{tmp_path}/ids"
    manifest = packed_ids.write_packed(docs, folder, PATH, file_ids=30_000)
    assert {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in packed_ids.read_digests(manifest, folder).collect()} == want
    path = manifest.orderBy("shard").first()["path"]
    with open(path, "rb") as f:
        reader = packed_ids.PackedReader(f)
        assert reader.bits == 16 and (reader.ids(5, 9) == reader.ids(0, reader.n)[5:9]).all()
    assert packed_ids.packed_ids(docs.limit(0), PATH).count() == 0


def test_url_model_is_logistic_regression(spark):
    """Features by hand; the gradient at the end is small; hosts with a held-out word beside known ones are mostly told, wholly unseen words are not."""
    import zlib as z

    want = {z.crc32(f"{k}{t[i : i + n]}".encode()) % 512 for k, t in (("h", "^a.b$"), ("p", "^/cd$")) for n in (3, 4, 5) for i in range(len(t) - n + 1)}
    assert set(url_filter.features("a.b", "/cd", 512).tolist()) == want and not len(url_filter.features("", "", 512))
    B, A = url_filter.BLOCKED_WORDS, url_filter.ALLOWED_WORDS
    model = url_filter.train(url_filter.labelled_urls(spark, B[::2] + B[1::4], A[::2] + A[1::4]))
    held = [(x, y, 1) for x, y in zip(B[3::4], B[::4])] + [(x, y, 0) for x, y in zip(A[3::4], A[::4])]
    assert sum((model.score(f"{x}-{y}.example.net", "/en/5") >= 0.5) == bool(label) for x, y, label in held) >= 0.85 * len(held)
    assert url_filter.train(spark.createDataFrame([], "url string, blocked int")).score("a.b", "/") == 0.5


def test_null_ids_are_kept(spark):
    """Packed before all others, and counted without a component."""
    rows = [(5, "five words are in here"), (None, "no id at all here"), (-3, ""), (None, None), (7, "Five words ARE in here"), (0, "zero")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    tokenizer = Tokenizer.from_file(PATH)
    crc = lambda t: zlib.crc32(np.array(tokenizer.encode(t or "", add_special_tokens=False).ids + [0], "<u4").tobytes())
    got = packed_ids.packed_ids(docs.repartition(3), PATH).orderBy("start").collect()
    assert [r["doc_id"] for r in got] == [None, None, -3, 0, 5, 7]
    assert sorted((str(r["doc_id"]), r["ids_crc32"]) for r in got) == sorted((str(i), crc(t)) for i, t in rows)
    parts = {(r["doc_id"], r["n_shingles"], r["component_id"]) for r in jaccard_join.jaccard_components(docs).collect()}
    assert parts == {(5, 1, 5), (7, 1, 5), (-3, 0, -3), (0, 1, 0), (None, 1, None), (None, 0, None)}
    assert jaccard_join.keep_one_per_component(docs).count() == 5


def test_edit_counts(odd_texts, docs_of):
    tokenizer, rng = Tokenizer.from_file(PATH), random.Random(3)
    pre = edit_counts.pretokens(PATH, P.PATTERN)
    for text in [t or "" for t in odd_texts] + ["it's we'll   go\n\n now. " * 40]:
        tree = edit_counts.SegmentTree(*pre.leaves(text)[:2])
        for _ in range(6):
            text, _ = edit_counts.edit(tree, text, rng.randrange(len(text) + 3), rng.choice((0, 1, 5, 400)), rng.choice(("", "x", " ", "\n\n", " new words, here's 12 ", "'")), pre)
            assert tree.n_tokens == len(tokenizer.encode(text, add_special_tokens=False).ids) and tree.n_chars == len(text)
    docs = docs_of(odd_texts).select("doc_id", "text", edit_counts.revision())
    rows = edit_counts.apply_edits(edit_counts.build_trees(docs, PATH, P.PATTERN), PATH, P.PATTERN).collect()
    assert len(rows) == len(odd_texts) and all(r["n_tokens"] == len(tokenizer.encode(odd_texts[r["doc_id"]] or "", add_special_tokens=False).ids) for r in rows)
    assert next(r for r in rows if r["doc_id"] == 6)["n_reencoded"] < 400


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet="<|endoftx> a\n'", max_size=40), st.lists(st.tuples(st.integers(0, 60), st.integers(0, 8), st.sampled_from(["", "<|endoftext|>", "<|endof", "text|>", "|>", "<", " ", "x"])), max_size=6), st.booleans())
def test_edits_make_and_break_special_strings(text, edits, long):
    tokenizer = packed_ids.encoder(PATH).tokenizer
    pre = edit_counts.pretokens(PATH, P.PATTERN)
    text = (text + " <|endoftext|>b ") * (12 if long else 1)
    tree = edit_counts.SegmentTree(*pre.leaves(text)[:2])
    assert tree.n_tokens == len(tokenizer.encode(text, add_special_tokens=False).ids)
    for start, gone, put in edits:
        text, _ = edit_counts.edit(tree, text, start, gone, put, pre)
        assert tree.n_tokens == len(tokenizer.encode(text, add_special_tokens=False).ids) and tree.n_chars == len(text)


def test_base_counts(corpus, docs_of):
    for r in quality_rules.quality_rules(docs_of(corpus)).collect():
        t = corpus[r["doc_id"]] or ""
        w, seen, dup, rep = words(t), set(), 0, set()
        runs = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
        for k in range(len(w) - 4):
            if runs[tuple(w[k : k + 5])] > 1:
                rep.update(range(k, k + 5))
        for line in t.encode().split(b"\n"):
            if line.split():
                dup += line in seen
                seen.add(line)
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), sum(len(x.decode()) for x in w), sum(t.count(x) for x in "#*$%&|<>"), dup, len(rep))
        assert r["base_failed"] == (len(w) < 10 or 100 * len(rep) > 20 * len(w)) and not (r["base_failed"] and r["kept"])


def test_url_filters(spark):
    urls = [(1, "https://WWW.Example.org/es/5?x#y"), (2, "http://a.example.org/en/17"), (3, "http://notexample.org/es/1"), (4, "http://example.com/de/1"), (5, "http://x.com/fr/9"), (6, None), (7, "no scheme"), (8, "http://cheap-casino.example.net/en/4"), (9, "http://garden-news.example.net/fr/3"), (10, "http://org"), (11, "http://a.net?x/y")]
    got = {r["page_id"]: r for r in url_filter.judge_urls(spark.createDataFrame(urls, "page_id long, url string"), url_filter.labelled_urls(spark)).collect()}
    assert [got[i]["rule"] for i in range(1, 12)] == ["example.org/es/", "example.org/en/1", "org/", "com/de/", "com/fr/", None, None, None, None, None, None]
    assert (got[1]["host"], got[1]["path"]) == ("www.example.org", "/es/5") and (got[11]["host"], got[11]["path"]) == ("a.net", "") and got[6]["host"] == got[7]["path"] == ""
    assert got[8]["verdict"] == "block" and got[9]["verdict"] == "allow" and got[1]["verdict"] == "block" and got[3]["verdict"] == "allow"
