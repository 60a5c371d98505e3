"""Quality classifier: an interpolated modified Kneser-Ney n-gram model of trusted text.

N-grams are of five bytes of the text as it stands, in UTF-8: nothing is folded, so
the table holds what the corpus holds and goes on growing with it. A language's
counts, and the counts of lower orders that Kneser-Ney derives from them, are tables
dealt by hash; joins of those shards give a probability to every n-gram that any
document holds. Far fewer n-grams than places in texts are distinct, so it is
probabilities that travel to documents and no document is taken apart into rows. A
document's perplexity, by byte, follows from a sum over its text.

Trusted rows are those labelled of quality 1 and not toxic. Three quarters of them
train; the others, unseen by the model, give each language its limit: the least of
their mean surprisals that a further trusted text stays within with probability
``QUANTILE`` at least, which is the one of rank ceil((n + 1) QUANTILE) of n. A language
with too few of them for such a rank takes the limit of all languages together, and
these the greatest mean surprisal where even they are too few.

A null text, or one too short for an n-gram, has null perplexity and is kept. A null
or unseen lang, or one without trusted text, uses the model of all languages
together. Without any trusted text everything is kept, of no documents nothing.
Repeated rows repeat; a null doc_id is judged and never trusted; repeated labels
count once; a very long text is summed in one piece.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosig.llm.words import give_back, slices, spread, text_buffers
from geosig.session import collect_garbage, cut

#: Symbols of a text are its bytes.
CLASSES, ORDER = 256, 5
#: Share of trusted text that the limit lets through.
QUANTILE = 0.98
#: n-grams of the models that a pass over documents holds; more languages than that take further passes, each over its own documents.
MOST_GRAMS = 8_000_000
#: n-grams that a task counts before it reports them.
MOST_COUNTED = 1_000_000
#: Ids of trusted rows go to every task while they are at most this many; beyond it rows are joined.
MOST_TRUSTED_SENT = 4_000_000
ALL = ""


def coded(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """n-gram of every byte that starts one, the text it is of, and how many each text has."""
    raw = data[offsets[0] : offsets[-1]].astype(np.int64)
    where = offsets - offsets[0]
    many = np.maximum(np.diff(where) - ORDER + 1, 0)
    doc = np.repeat(np.arange(len(many)), many)
    if not len(doc):
        return np.zeros(0, np.int64), doc, many
    gram = np.zeros(len(raw) - ORDER + 1, np.int64)
    for i in range(ORDER):
        gram = gram * CLASSES + raw[i : len(raw) - ORDER + 1 + i]
    return gram[spread(where[:-1], many)], doc, many


def surprisals(gram: np.ndarray, table: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """Of each n-gram in a table of ascending n-grams; one that it lacks is as likely as any."""
    known, s = table
    if not len(known):
        return np.full(len(gram), np.log(CLASSES))
    at = np.minimum(np.searchsorted(known, gram), len(known) - 1)
    return np.where(known[at] == gram, s[at], np.log(CLASSES))


def trusted_ids(labels: DataFrame) -> DataFrame:
    return labels.filter("quality = 1 and coalesce(toxic, 0) = 0 and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()


def with_trust(docs: DataFrame, labels: DataFrame) -> tuple[DataFrame, np.ndarray | None]:
    """Rows (doc_id, text, lang, trusted); the sorted trusted ids where they are few enough to send, else joined in."""
    ids = trusted_ids(labels)
    rows = docs.select(F.col("doc_id").cast("long"), "text", F.coalesce(F.col("lang"), F.lit(ALL)).alias("lang"))
    if ids.count() <= MOST_TRUSTED_SENT:
        return rows.withColumn("trusted", F.lit(False)), np.sort(ids.toArrow().column(0).to_numpy())
    return rows.join(ids.withColumn("trusted", F.lit(True)), "doc_id", "left").withColumn("trusted", F.coalesce("trusted", F.lit(False))), None


def _folds(batch: pa.RecordBatch, sent: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Which rows train, and which give limits."""
    ids = pc.fill_null(batch.column(0), -1).to_numpy(zero_copy_only=False)
    if sent is None:
        trusted = batch.column(3).to_numpy(zero_copy_only=False)
    elif len(sent):
        trusted = sent[np.minimum(np.searchsorted(sent, ids), len(sent) - 1)] == ids
    else:
        trusted = np.zeros(len(ids), bool)
    limit = (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(62)) == 0
    return trusted & ~limit, trusted & limit


def gram_counts(rows: DataFrame, sent: np.ndarray | None) -> DataFrame:
    """(lang, gram, c): occurrences in training text, 0 for n-grams that only other text holds."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[tuple[np.ndarray, np.ndarray]]] = {}

        def merged() -> int:
            for lang, parts in held.items():
                gram, at = np.unique(np.concatenate([g for g, _ in parts]), return_inverse=True)
                held[lang] = [(gram, np.bincount(at, np.concatenate([c for _, c in parts])).astype(np.int64))]
            return sum(len(parts[0][0]) for parts in held.values())

        def report() -> Iterator[pa.RecordBatch]:
            merged()
            for lang, [(gram, c)] in held.items():
                yield pa.RecordBatch.from_arrays([pa.repeat(pa.scalar(lang, pa.string()), len(gram)), pa.array(gram), pa.array(c)], ["lang", "gram", "c"])
            held.clear()

        n = 0
        for batch in batches:
            train, _ = _folds(batch, sent)
            data, offsets = text_buffers(batch.column(1))
            langs = np.array(batch.column(2).to_pylist(), object)
            for a, b in slices(offsets):
                gram, doc, _ = coded(data, offsets[a : b + 1])
                # the lowest bit tells text that trains; n-grams of other text count nothing, and are met
                gram = gram << 1 | train[a:b][doc]
                for lang in set(langs[a:b]):
                    met, times = np.unique(gram[(langs[a:b] == lang)[doc]], return_counts=True)
                    if len(met):
                        held.setdefault(lang, []).append((met >> 1, times * (met & 1)))
                        n += len(met)
                if n > 2 * MOST_COUNTED and (n := merged()) > MOST_COUNTED:
                    yield from report()
                    n = 0
        yield from report()
        give_back()

    return rows.mapInArrow(count, "lang string, gram long, c long").groupBy("lang", "gram").agg(F.sum("c").alias("c"))


def _discounts(types: DataFrame) -> DataFrame:
    """Modified Kneser-Ney discounts of a language, from its counts of counts."""
    n = [F.sum(F.when(F.col("c") == i, 1).otherwise(0)).cast("double").alias(f"n{i}") for i in (1, 2, 3, 4)]
    y = F.col("n1") / (F.col("n1") + 2 * F.col("n2"))
    d = [F.when((F.col(f"n{i}") > 0) & (F.col("n1") > 0), i - (i + 1) * y * F.col(f"n{i + 1}") / F.greatest(F.col(f"n{i}"), F.lit(1.0))).otherwise(F.lit(0.5 * i)) for i in (1, 2, 3)]
    return types.groupBy("lang").agg(*n).select("lang", *(F.greatest(F.lit(0.05 * i), F.least(F.lit(0.95 * i), x)).alias(f"d{i}") for i, x in enumerate(d, 1)))


def probabilities(counts: DataFrame) -> DataFrame:
    """(lang, gram, p) of every n-gram of ``counts``, by joins of count shards from the lowest order up."""
    size = [CLASSES**k for k in range(ORDER + 1)]
    types, asked = counts.filter("c > 0"), counts.select("lang", "gram")
    levels = []
    for k in range(ORDER, 0, -1):
        levels.append((k, types, asked))
        rest = F.col("gram") % size[k - 1]
        # below the highest order, a count is the number of distinct characters seen before
        if k > 1:  # written, as every level is read several times and one plan of all of them is large
            types = cut(types.groupBy("lang", rest.alias("gram")).agg(F.count(F.lit(1)).alias("c")), "types")
            asked = cut(asked.select("lang", rest.alias("gram")).distinct(), "asked")
    lower = None
    for k, types, asked in reversed(levels):
        cut_off = F.when(F.col("c") == 1, F.col("d1")).when(F.col("c") == 2, F.col("d2")).otherwise(F.col("d3"))
        types = types.join(F.broadcast(_discounts(types)), "lang").select("lang", "gram", "c", F.expr(f"gram div {CLASSES}").alias("context"), cut_off.alias("d"))
        contexts = types.groupBy("lang", "context").agg(F.sum("c").alias("total"), F.sum("d").alias("left"))
        level = asked.withColumn("context", F.expr(f"gram div {CLASSES}")).join(contexts, ["lang", "context"], "left").join(types.select("lang", "gram", "c", "d"), ["lang", "gram"], "left")
        if lower is None:
            level = level.withColumn("q", F.lit(1.0 / CLASSES))
        else:
            level = level.withColumn("rest", F.col("gram") % size[k - 1]).join(lower.select("lang", F.col("gram").alias("rest"), F.col("p").alias("q")), ["lang", "rest"])
        p = F.when(F.col("total") > 0, (F.coalesce(F.col("c") - F.col("d"), F.lit(0.0)) + F.col("left") * F.col("q")) / F.col("total")).otherwise(F.col("q"))
        lower = level.select("lang", F.col("gram").cast("long").alias("gram"), p.alias("p"))
        if k < ORDER:
            lower = cut(lower, "probabilities")
    return lower


def surprisal_tables(docs: DataFrame, sent: np.ndarray | None, most: int = MOST_GRAMS) -> tuple[DataFrame, list[list[str]]]:
    """(lang, gram, s), the negative log probabilities of every language's model and of ALL; and the languages by the pass that holds them, ALL in the last."""
    counts = cut(gram_counts(docs, sent), "gram_counts")
    trained = counts.filter((F.col("c") > 0) & (F.col("lang") != ALL)).select("lang").distinct()
    pooled = counts.groupBy("gram").agg(F.sum("c").alias("c")).select(F.lit(ALL).alias("lang"), "gram", "c")
    wanted = counts.join(trained, "lang", "left_semi").unionByName(pooled)
    rows = cut(probabilities(wanted).select("lang", "gram", (-F.log("p")).cast("float").alias("s")), "surprisals")
    passes, held = [[]], 0
    for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("lang") == ALL, "lang").collect():
        if held and held + r["n"] > most:
            passes.append([])
            held = 0
        passes[-1].append(r["lang"])
        held += r["n"]
    return rows, passes


def _passes(docs: DataFrame, rows: DataFrame, passes: list[list[str]]) -> Iterator[tuple[DataFrame, dict[str, tuple[np.ndarray, np.ndarray]]]]:
    """Documents and the models that judge them; every document is in one pass: of its language, or of ALL where that has no model."""
    known = [lang for part in passes for lang in part if lang != ALL]
    lang = F.coalesce(F.col("lang"), F.lit(ALL))
    for part in passes:
        tables = {}
        for name in part:
            mine = rows.filter(F.col("lang") == name).select("gram", "s").toArrow()
            gram, s = mine.column("gram").to_numpy(), mine.column("s").to_numpy()
            at = np.argsort(gram)
            tables[name] = gram[at], s[at]
        if len(passes) == 1:
            yield docs, tables
        else:
            named = lang.isin([x for x in part if x != ALL])
            yield docs.filter(named | ~lang.isin(known) if ALL in part else named), tables


SCORED = "doc_id long, lang string, model string, n_grams long, surprisal double, gives_limit boolean"


def scores(docs: DataFrame, sent: np.ndarray | None, models: tuple[DataFrame, list[list[str]]]) -> DataFrame:
    """Summed surprisal of every document under its language's model."""
    out = None
    for some, tables in _passes(docs, *models):
        one = _scores(some, sent, tables)
        out = one if out is None else out.unionByName(one)
    return out


def _scores(docs: DataFrame, sent: np.ndarray | None, tables: dict) -> DataFrame:
    def score(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            _, limit = _folds(batch, sent)
            data, offsets = text_buffers(batch.column(1))
            models = np.array([x if x in tables else ALL for x in batch.column(2).to_pylist()], object)
            for a, b in slices(offsets):
                gram, doc, many = coded(data, offsets[a : b + 1])
                total = np.zeros(b - a)
                for lang in set(models[a:b]):
                    mine = (models[a:b] == lang)[doc]
                    total += np.bincount(doc[mine], surprisals(gram[mine], tables[lang]), b - a)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), batch.column(2).slice(a, b - a), pa.array(models[a:b].tolist(), pa.string()), pa.array(many, pa.int64()), pa.array(total), pa.array(limit[a:b])], ["doc_id", "lang", "model", "n_grams", "surprisal", "gives_limit"])
        give_back()

    return docs.mapInArrow(score, SCORED)


def limits(scored: DataFrame) -> dict[str, float]:
    """Model to the limit of the mean surprisal, from held-back trusted text; models with too little of it are left to ALL."""
    held = scored.filter("gives_limit and n_grams > 0").select("model", (F.col("surprisal") / F.col("n_grams")).alias("mean"))
    held = held.unionByName(held.filter(F.col("model") != ALL).withColumn("model", F.lit(ALL)))
    rank = {}
    for r in held.groupBy("model").agg(F.count(F.lit(1)).alias("n")).collect():
        k = math.ceil((r["n"] + 1) * QUANTILE)
        if k <= r["n"] or r["model"] == ALL:
            rank[r["model"]] = (min(k, r["n"]) - 0.5) / r["n"]
    if not rank:
        return {}
    models = sorted(rank)
    found = held.filter(F.col("model").isin(models)).groupBy("model").agg(F.percentile_approx("mean", [rank[m] for m in models], 10_000).alias("at"))
    return {r["model"]: r["at"][models.index(r["model"])] for r in found.collect()}


def _verdict(known: dict[str, float]):
    """Columns perplexity, perplexity_limit and kept over those of SCORED."""
    high = F.lit(known.get(ALL)).cast("double")
    for lang, h in sorted(known.items()):
        high = F.when(F.col("model") == lang, h).otherwise(high)
    mean = F.try_divide(F.col("surprisal"), F.col("n_grams"))
    return F.exp(mean), F.exp(high), F.coalesce(mean <= high, F.lit(True))


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, lang, n_grams, perplexity, perplexity_limit, kept."""
    rows, sent = with_trust(docs, labels)
    scored = cut(scores(rows, sent, surprisal_tables(rows, sent)), "scores")
    perplexity, high, kept = _verdict(limits(scored))
    return scored.select("doc_id", F.nullif(F.col("lang"), F.lit(ALL)).alias("lang"), "n_grams", perplexity.alias("perplexity"), high.alias("perplexity_limit"), kept.alias("kept"))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``docs``, all columns, without the rows that the classifier rejects.

    Verdicts come in one pass over the rows themselves, so no join is needed and
    rows without a usable doc_id are judged like any other.
    """
    rows, sent = with_trust(docs, labels)
    models = surprisal_tables(rows, sent)
    # tasks hold the models beside a heap that the joins have filled
    collect_garbage(docs.sparkSession)
    known = limits(cut(scores(rows, sent, models), "scores"))
    if not known:
        return docs
    collect_garbage(docs.sparkSession)
    out = None
    for some, tables in _passes(docs, *models):
        one = _kept(some, tables, known)
        out = one if out is None else out.unionByName(one)
    return out


def _kept(docs: DataFrame, tables: dict, known: dict[str, float]) -> DataFrame:
    def clean(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.schema.get_field_index
            data, offsets = text_buffers(batch.column(names("text")))
            models = np.array([x if x in tables else ALL for x in batch.column(names("lang")).to_pylist()], object)
            for a, b in slices(offsets):
                gram, doc, many = coded(data, offsets[a : b + 1])
                keep = many == 0
                for lang in set(models[a:b]):
                    here = models[a:b] == lang
                    mine = here[doc]
                    total = np.bincount(doc[mine], surprisals(gram[mine], tables[lang]), b - a)
                    keep |= here & (total / np.maximum(many, 1) <= known.get(lang, known[ALL]))
                yield batch.slice(a, b - a).filter(pa.array(keep))
        give_back()

    return docs.mapInArrow(clean, docs.schema)
