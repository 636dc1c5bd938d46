"""Quality rules in DataFrame functions only: base counts, and divergence from language references.

One pass over the texts counts what every rule needs; counts are stored, and all that follows reads them.  A document has
two histograms: characters by class, and words by a list of common words of its language (everything else in one more
bin).  A language's reference comes from all its documents that pass the base rule, and no source can shift it alone: a
bin is the lower median, over the language's sources, of its share in a source (sources of little text count as one).
A document is compared with the reference of its own language by the Jensen-Shannon distance (square root of the
divergence to base two, so between 0 and 1).  The limit for words is relative to the distance of a text that holds no
common word at all.  Short texts and languages with little text get no verdict: their histograms are too noisy (the
minimum-length guards).

References can be fitted once (``references``), written as a table and passed to later calls, so that verdicts do not
depend on what is judged together.  The lists of ``COMMON_WORDS`` are a parameter; a language without one gets the most
frequent words of all its texts.

Edge cases: a null or empty text has no words and fails the base rule; a null language is a stratum of its own, apart
from an empty one; null sources are one source; repeated rows count in the references each time; an empty table gives no
rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from urank.llm.common import checkpointed, pick, place_of, small

MIN_WORDS, MAX_REPEAT_PERCENT, REPEAT_WINDOW = 20, 30, 8
#: Guards: characters and words of a document, characters of a language's reference.
GUARD_CHARS, GUARD_WORDS, GUARD_REFERENCE = 200, 100, 20_000
#: Largest distance of character classes that is kept, and of words as a part of that of a text without any common word.
MAX_CLASS_DISTANCE, WORD_PART = 0.30, 0.85
#: References of so many languages are broadcast (some hundred bytes each); beyond that they are joined by language.
MAX_BROADCAST_LANGUAGES = 10_000

#: Common words by language.
COMMON_WORDS = {
    "en": "the of and to in is that for it as was with be by on not are this at from or an".split(),
    "de": "der die und in den von zu das mit sich des auf für ist im dem nicht ein eine als auch".split(),
    "fr": "de la le et les des en un du une que est pour qui dans par plus au sur ne pas".split(),
    "es": "de la que el en y a los se del las un por con no una su para es al lo".split(),
}
#: Words of a list that is made from the texts, and words that the sketch follows to find them.
LIST_WORDS, FOLLOWED = 22, 10_000
WIDTH = 1 + max(LIST_WORDS, *map(len, COMMON_WORDS.values()))
#: Shares are counted in parts of so many.
PARTS = 1e9
#: Character classes in the order of their bins; each is counted in what the ones before leave over.
CLASSES = (r"[a-z]+", r"[\x20\x09-\x0D]+", r"[^\x00-\x7F]+", r"[A-Z]+", r"[.,;:!?'\"()\-]+", r"[#*$%&|<>]+", r"[0-9]+")
N_CLASSES = len(CLASSES) + 1
SYMBOLS = CLASSES.index(r"[#*$%&|<>]+")


def _let(value: Column, body) -> Column:
    """Evaluate ``value`` once and use it in ``body`` any number of times."""
    return F.transform(F.array(value), body)[0]


def _counted(docs: DataFrame, words: bool) -> DataFrame:
    """Add t_, words_ (array) and classes_ (bins of characters)."""
    out = docs.withColumn("rest0_", F.col("t_"))
    for k, pattern in enumerate(CLASSES):
        out = out.withColumn(f"rest{k + 1}_", F.regexp_replace(f"rest{k}_", pattern, ""))
    bins = [F.length(f"rest{k}_") - F.length(f"rest{k + 1}_") for k in range(len(CLASSES))] + [F.length(f"rest{len(CLASSES)}_")]
    out = out.withColumn("classes_", F.transform(F.array(*bins), lambda n: n.cast("long")))
    out = out.drop(*(f"rest{k}_" for k in range(len(CLASSES) + 1)))
    return out.withColumn("words_", F.array_remove(F.split("t_", r"[\x20\x09-\x0D]+"), "")) if words else out


def _word_bins(words: Column, list_: Column) -> Column:
    """Counts of the listed words, then of all other words."""
    every = sorted({w for ws in COMMON_WORDS.values() for w in ws})

    def bins(common: Column) -> Column:
        of = F.transform(list_, lambda c: F.size(F.filter(common, lambda w: w == c)).cast("long"))
        return _let(of, lambda n: F.concat(n, F.array(F.size(words).cast("long") - F.aggregate(n, F.lit(0).cast("long"), lambda a, b: a + b))))

    # one look-up in a set of all shipped words leaves few words to compare
    return _let(F.when(_stratum_in(F.col("lang_")), F.filter(words, lambda w: w.isin(every))).otherwise(words), bins)


def _stratum(lang: Column) -> Column:
    """A language as a key that tells null from empty."""
    return F.when(lang.isNull(), F.lit("0")).otherwise(F.concat(F.lit("1"), lang))


def _stratum_in(stratum: Column) -> Column:
    return stratum.isin([f"1{k}" for k in COMMON_WORDS])


def word_lists(documents: DataFrame) -> DataFrame:
    """Per language without a shipped list: lang_ and list_, its most frequent words (padded with empty ones)."""
    docs = pick(documents, "text", "lang").select(_stratum(F.col("lang")).alias("lang_"), "text").where(~_stratum_in(F.col("lang_")))
    words = docs.select("lang_", F.explode(F.array_remove(F.split("text", r"[\x20\x09-\x0D]+"), "")).alias("word")).where(F.length("word") <= 64)
    top = words.groupBy("lang_").agg(F.expr(f"approx_top_k(word, {LIST_WORDS}, {FOLLOWED})").alias("top"))
    return top.select("lang_", F.array_sort(F.transform("top", lambda t: t["item"])).alias("list_"))


def _repeat_words(words: Column) -> Column:
    """Words inside windows of REPEAT_WINDOW words (a power of two) that occur twice or more in the text."""
    size = REPEAT_WINDOW

    def doubled(h: Column, step: int) -> Column:
        # from hashes of runs of ``step`` words those of twice as many; the last few, of shorter runs, are cut off below
        joined = _let(h, lambda a: F.transform(a, lambda x, k: F.xxhash64(x, F.get(a, k + step))))
        return joined if 2 * step == size else doubled(joined, 2 * step)

    runs = doubled(F.transform(words, lambda w: F.xxhash64(w)), 1)
    hashes = F.when(F.size(words) >= size, F.slice(runs, F.lit(1), F.size(words) - (size - 1)))

    def covered(at: Column) -> Column:
        # each window adds what the one before it does not cover
        fresh = F.transform(at, lambda p, k: F.least(F.lit(size), p - F.coalesce(F.get(at, k - 1), p - size)))
        return F.aggregate(fresh, F.lit(0).cast("long"), lambda a, b: a + b)

    def starts(ordered: Column) -> Column:
        same = lambda e, k: F.coalesce(F.get(ordered, k)["h"] == e["h"], F.lit(False))
        twice = F.filter(ordered, lambda e, k: same(e, k - 1) | same(e, k + 1))
        return _let(F.sort_array(F.transform(twice, lambda e: e["p"])), covered)

    def any_repeat(h: Column) -> Column:
        pairs = F.transform(h, lambda x, k: F.struct(x.alias("h"), k.alias("p")))
        return F.when(F.size(F.array_distinct(h)) < F.size(h), _let(F.sort_array(pairs), starts)).otherwise(F.lit(0).cast("long"))

    return F.coalesce(_let(hashes, any_repeat), F.lit(0).cast("long"))


def _base_failed(n_words: Column, n_repeat_words: Column) -> Column:
    return (n_words < MIN_WORDS) | (100 * n_repeat_words > MAX_REPEAT_PERCENT * n_words)


def js_distance(p: Column, q: Column) -> Column:
    """Jensen-Shannon distance of two histograms of counts; null if either is empty."""
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, n: s + n)
    part = lambda x, m: F.when(x > 0, x * F.log2(x / m)).otherwise(F.lit(0.0))
    terms = lambda sp, sq: F.zip_with(p, q, lambda a, b: (part(a / sp, (a / sp + b / sq) / 2) + part(b / sq, (a / sp + b / sq) / 2)) / 2)
    both = _let(F.struct(total(p).alias("p"), total(q).alias("q")), lambda s: F.when((s["p"] > 0) & (s["q"] > 0), F.aggregate(terms(s["p"], s["q"]), F.lit(0.0), lambda x, y: x + y)))
    return F.sqrt(_let(both, lambda b: F.when(b < 0, F.lit(0.0)).otherwise(b)))


def _lists(documents: DataFrame) -> DataFrame | None:
    """Lists made from the texts, if a language needs one; counted before they are broadcast."""
    if pick(documents, "lang").where(~_stratum_in(_stratum(F.col("lang")))).isEmpty():
        return None
    return small(checkpointed(word_lists(documents)), MAX_BROADCAST_LANGUAGES)


def measured(documents: DataFrame, shown: list[str] | None = None, refs: DataFrame | None = None) -> DataFrame:
    """The one pass over texts: the columns ``shown`` (all if None) as d0_, d1_, ..., then counts, stored as a table.

    Lists of languages without a shipped one are those of the references, if given.
    """
    names = documents.columns
    lists = _lists(documents) if refs is None else small(refs.select("lang_", "list_"), MAX_BROADCAST_LANGUAGES)
    own = documents.toDF(*(f"d{k}_" for k in range(len(names))))
    text, lang, source = (F.col(f"d{place_of(documents, n)}_") for n in ("text", "lang", "source"))
    docs = own.withColumns({"t_": F.coalesce(text, F.lit("")), "lang_": _stratum(lang), "source_": _stratum(source)})
    shipped = F.lit(None).cast("array<string>")
    for name, ws in COMMON_WORDS.items():
        shipped = F.when(F.col("lang_") == f"1{name}", F.array(*map(F.lit, ws))).otherwise(shipped)
    if lists is None:
        docs = docs.withColumn("list_", F.coalesce(shipped, F.array().cast("array<string>")))
    else:
        docs = docs.join(lists.withColumnRenamed("list_", "made_"), "lang_", "left").withColumn("list_", F.coalesce(shipped, "made_", F.array().cast("array<string>")))
    c = _counted(docs, words=True).withColumn("n_words_", F.size("words_").cast("long"))
    c = c.withColumn("bins_", _word_bins(F.col("words_"), F.col("list_"))).withColumn("n_repeat_words_", _repeat_words(F.col("words_")))
    lines = F.filter(F.split("t_", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    total = F.aggregate("classes_", F.lit(0).cast("long"), lambda a, b: a + b)
    c = c.withColumn("n_dup_lines_", _let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"))
    c = c.withColumn("n_chars_", total).withColumn("word_chars_", total - F.col("classes_")[1]).withColumn("n_symbols_", F.col("classes_")[SYMBOLS])
    c = c.withColumn("base_failed_", _base_failed(F.col("n_words_"), F.col("n_repeat_words_")))
    kept = [f"d{k}_" for k, n in enumerate(names) if shown is None or n in shown]
    return checkpointed(c.select(*kept, "lang_", "source_", "classes_", "bins_", "list_", "n_chars_", *(f"{n}_" for n in COUNTS), "base_failed_"))


COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def references(documents: DataFrame) -> DataFrame:
    """Per language: lang_, list_ (common words), ref_classes_ and ref_words_ (shares), ref_none_ (distance of a text of no
    common word).

    A language whose documents that pass the base rule have under ``GUARD_REFERENCE`` characters has none.
    """
    return _references(measured(documents, []))


def _references(counts: DataFrame) -> DataFrame:
    names = [*(f"c{k}_" for k in range(N_CLASSES)), *(f"w{k}_" for k in range(WIDTH))]
    bins = [*(F.get("classes_", F.lit(k)) for k in range(N_CLASSES)), *(F.get("bins_", F.lit(k)) for k in range(WIDTH))]
    sums = [F.max("list_").alias("list_"), *(F.sum(b).alias(n) for b, n in zip(bins, names, strict=True))]
    per = counts.where(~F.col("base_failed_")).groupBy("lang_", "source_").agg(*sums)
    chars = sum(F.col(n) for n in names[:N_CLASSES])
    # sources of little text are one
    pooled = per.withColumn("source_", F.when(chars >= GUARD_REFERENCE, F.col("source_"))).groupBy("lang_", "source_").agg(F.max("list_").alias("list_"), *(F.sum(n).alias(n) for n in names))
    pooled = pooled.withColumn("chars_", chars).where(F.col("chars_") >= GUARD_REFERENCE)
    n_words = sum(F.coalesce(n, F.lit(0)) for n in names[N_CLASSES:])
    shares = [F.floor(F.col(n) / (F.col("chars_") if n[0] == "c" else n_words) * PARTS).cast("long") for n in names]
    medians = [F.expr(f"percentile_disc(0.5) within group (order by {n})").cast("long").alias(n) for n in names]
    per = pooled.select("lang_", "list_", *(s.alias(n) for s, n in zip(shares, names, strict=True))).groupBy("lang_").agg(F.max("list_").alias("list_"), *medians)
    words = F.filter(F.array(*names[N_CLASSES:]), lambda n: n.isNotNull())
    out = per.select("lang_", "list_", F.array(*names[:N_CLASSES]).alias("ref_classes_"), words.alias("ref_words_"))
    none = F.transform("ref_words_", lambda n, k: (k == F.size("ref_words_") - 1).cast("long"))
    return out.withColumn("ref_none_", js_distance(none, F.col("ref_words_")))


def _judged(counts: DataFrame, refs: DataFrame) -> DataFrame:
    """The counts with distances and kept_.  References, a row for each language, are counted before they are broadcast."""
    c = counts.join(small(refs.drop("list_"), MAX_BROADCAST_LANGUAGES), "lang_", "left")
    c = c.withColumn("class_distance_", js_distance(F.col("classes_"), F.col("ref_classes_"))).withColumn("word_distance_", js_distance(F.col("bins_"), F.col("ref_words_")))
    odd_classes = (F.col("n_chars_") >= GUARD_CHARS) & (F.col("class_distance_") > MAX_CLASS_DISTANCE)
    odd_words = (F.col("n_words_") >= GUARD_WORDS) & (F.col("word_distance_") > F.col("ref_none_") * WORD_PART)
    diverges = F.coalesce(odd_classes, F.lit(False)) | F.coalesce(odd_words, F.lit(False))
    return c.withColumn("kept_", ~F.col("base_failed_") & ~diverges)


def quality_rules(documents: DataFrame, refs: DataFrame | None = None) -> DataFrame:
    """Per document: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept."""
    counts = measured(documents, [documents.columns[place_of(documents, "doc_id")]], refs)
    j = _judged(counts, checkpointed(_references(counts)) if refs is None else refs)
    return j.select(F.col(f"d{place_of(documents, 'doc_id')}_").alias("doc_id"), *(F.col(f"{n}_").alias(n) for n in (*COUNTS, "base_failed", "kept")))


def distances(documents: DataFrame, refs: DataFrame | None = None) -> DataFrame:
    """Per document, for a look at limits: doc_id, n_words, base_failed, class_distance, word_distance, none_distance, kept."""
    counts = measured(documents, [documents.columns[place_of(documents, "doc_id")]], refs)
    j = _judged(counts, checkpointed(_references(counts)) if refs is None else refs)
    shown = {"n_words_": "n_words", "base_failed_": "base_failed", "class_distance_": "class_distance", "word_distance_": "word_distance", "ref_none_": "none_distance", "kept_": "kept"}
    return j.select(F.col(f"d{place_of(documents, 'doc_id')}_").alias("doc_id"), *(F.col(k).alias(v) for k, v in shown.items()))


def passed(documents: DataFrame, refs: DataFrame | None = None) -> DataFrame:
    """The documents that the rules keep, with their own columns."""
    counts = measured(documents, None, refs)
    j = _judged(counts, checkpointed(_references(counts)) if refs is None else refs)
    return j.where("kept_").select(*(F.col(f"d{k}_").alias(n) for k, n in enumerate(documents.columns)))
