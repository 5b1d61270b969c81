"""Quality rules: divergence of a document's histograms from those of its language. DataFrame functions only.

Each document gets two histograms: character classes over its code points, and common words of its language over its
words. The reference of a language is the mean of these histograms over all of its documents that pass the length guard
and lie near a first such mean (so junk of a foreign shape doesn't pull it).
A document is rejected if the Jensen-Shannon distance (root of the divergence in bits, 0 to 1) from its reference is
above the limit in either histogram.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nestjoin.llm.common import SPACES, cut, written

#: Frequent function words by language.
COMMON_WORDS = {
    "en": ["the", "of", "and", "to", "a", "in", "is", "that", "for", "it", "as", "with"],
    "de": ["der", "die", "und", "das", "in", "zu", "den", "von", "mit", "nicht", "ist", "ein"],
    "fr": ["de", "la", "le", "et", "les", "des", "un", "une", "que", "en", "du", "est"],
    "es": ["de", "la", "que", "el", "en", "y", "los", "se", "del", "las", "un", "por"],
}
#: Shares that are usual in prose, of the classes below and of the common words by their rank.
USUAL_CLASSES = [0.02, 0.005, 0.16, 0.025, 0.002, 0.788]
USUAL_WORDS = [0.055, 0.029, 0.023, 0.016, 0.014, 0.012, 0.01, 0.009, 0.0075, 0.007, 0.006, 0.0055, 0.806]
#: Documents that a language's own reference needs; with fewer its documents are compared with the usual shares.
LEAST_ROWS = 20
#: The classes of characters, as patterns; what is in none of them is the last class.
CLASSES = [r"\p{Lu}", r"[0-9]", SPACES, r"[.,;:'\"()\-]", r"[!?#*$%&|<>@~^_=+/\\{}\[\]]"]
SYMBOLS = r"[#*$%&|<>]"


def let(value: Column, body) -> Column:
    """`body(value)` with `value` computed once a row."""
    return F.transform(F.array(value), body)[0]


def words(text: Column) -> Column:
    return F.array_remove(F.split(text, f"{SPACES}+"), "")


def repeated_words(w: Column, width: int = 3) -> Column:
    """Words in windows of `width` that are found twice or more, the first included.

    Windows are compared by 64-bit hash, sorted next to each other; a text without equal hashes is done at once.
    """
    def covered(h: Column) -> Column:
        order = F.array_sort(F.transform(h, lambda x, i: F.struct(x.alias("x"), i.alias("i"))))
        same = lambda s, j, k: F.coalesce(F.get(s, k)["x"] == F.get(s, j)["x"], F.lit(False))
        hits = lambda s: F.filter(s, lambda e, j: same(s, j, j - 1) | same(s, j, j + 1))
        spread = lambda s: F.flatten(F.transform(hits(s), lambda e: F.sequence(e["i"], e["i"] + (width - 1))))
        return F.size(F.array_distinct(let(order, spread)))

    hashes = F.transform(F.sequence(F.lit(0), F.size(w) - width), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(width)]))
    full = let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(covered(h)))
    return F.when(F.size(w) < width, F.lit(0)).otherwise(full).cast("long")


def histogram(counts: list[Column], total: Column) -> Column:
    """Shares of `counts` in `total`, and the rest as last bin."""
    t = F.greatest(total, F.lit(1)).cast("double")
    return F.array(*[c / t for c in counts], (total - sum(counts[1:], counts[0])) / t)


def js_distance(p: Column, q: Column) -> Column:
    """Root of the Jensen-Shannon divergence in bits of two arrays of shares."""
    part = lambda a, b: F.when(a > 0, a * F.log2(2 * a / (a + b))).otherwise(F.lit(0.0))
    total = F.aggregate(F.zip_with(p, q, lambda a, b: part(a, b) + part(b, a)), F.lit(0.0), lambda s, x: s + x)
    return F.sqrt(F.greatest(total, F.lit(0.0)) / 2)


def features(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", row: bool = False) -> DataFrame:
    """One row per document with its counts and histograms, without the text. Null texts are empty; a null or unknown
    language is its own group `other`, with the first words of all lists."""
    known = F.col(lang_col).isin(*COMMON_WORDS)
    t = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    base = df.select(*([F.struct("*").alias("row")] if row else []), F.col(id_col).alias("doc_id"), F.when(known, F.col(lang_col)).otherwise(F.lit("other")).alias("lang_key"), t.alias("t"), words(t).alias("w"))
    listed = F.lit(None)
    size = len(next(iter(COMMON_WORDS.values())))
    for lang, own in {**COMMON_WORDS, "other": [x for own in COMMON_WORDS.values() for x in own[: size // len(COMMON_WORDS)]]}.items():
        listed = F.when(F.col("lang_key") == lang, F.array(*map(F.lit, own))).otherwise(listed)
    every = sorted({x for own in COMMON_WORDS.values() for x in own})
    lines = F.filter(F.split(F.col("t"), "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    count = lambda pattern: F.length("t") - F.length(F.regexp_replace("t", pattern, ""))
    low = F.filter(F.transform("w", F.lower), lambda x: x.isin(*every))
    common = let(low, lambda c: F.transform(listed, lambda k: F.size(F.filter(c, lambda x: x == k))))
    return base.select(
        *(["row"] if row else []), "doc_id", "lang_key",
        F.size("w").cast("long").alias("n_words"),
        F.length(F.array_join("w", "")).cast("long").alias("word_chars"),
        count(SYMBOLS).cast("long").alias("n_symbols"),
        let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        repeated_words(F.col("w")).alias("n_repeat_words"),
        F.length("t").alias("n_chars"),
        F.array(*[count(c) for c in CLASSES]).alias("in_class"),
        common.alias("in_common"),
    )


CLASS_BINS, WORD_BINS = len(CLASSES) + 1, len(next(iter(COMMON_WORDS.values()))) + 1


def shares(counted: DataFrame) -> DataFrame:
    return counted.select(
        "*",
        histogram([F.col("in_class")[i] for i in range(CLASS_BINS - 1)], F.col("n_chars")).alias("p_class"),
        histogram([F.col("in_common")[i] for i in range(WORD_BINS - 1)], F.col("n_words")).alias("p_common"),
    )


def against(rows: DataFrame, reference: DataFrame) -> DataFrame:
    """Adds class_distance and word_distance from the reference of the row's language (0 where it says nothing)."""
    distance = lambda p, q: F.coalesce(js_distance(F.col(p), F.col(q)), F.lit(0.0))
    joined = rows.join(F.broadcast(reference), F.col("lang_key") == F.col("ref_lang"), "left")
    return joined.withColumns({"class_distance": distance("p_class", "q_class"), "word_distance": distance("p_common", "q_common")}).drop("ref_lang", "q_class", "q_common")


def references(rows: DataFrame, min_words: int = 50, trim: float = 0.25, least_rows: int = LEAST_ROWS) -> DataFrame:
    """(ref_lang, q_class, q_common): mean shares by language, five rows; refitted on what lies within `trim` of a first mean.

    A group with fewer than `least_rows` such documents gets the usual shares of prose; the words of the mixed group `other` have
    no usual shares, so there its character classes alone are compared.
    """
    means = lambda c, k: F.array(*[F.avg(F.col(c)[i]) for i in range(k)])
    mean = lambda x: x.groupBy(F.col("lang_key").alias("ref_lang")).agg(means("p_class", CLASS_BINS).alias("q_class"), means("p_common", WORD_BINS).alias("q_common"), F.count("*").alias("fitted"))
    guarded = rows.where(F.col("n_words") >= min_words)
    near = against(guarded, mean(guarded).drop("fitted")).where((F.col("class_distance") <= trim) & (F.col("word_distance") <= trim))
    langs = rows.sparkSession.range(1).select(F.explode(F.array(*[F.lit(x) for x in [*COMMON_WORDS, "other"]])).alias("lang"))
    own = mean(near).where(F.col("fitted") >= least_rows)
    usual = lambda x: F.array(*[F.lit(v) for v in x])
    words_ = F.coalesce("q_common", F.when(F.col("lang") != "other", usual(USUAL_WORDS)))
    return langs.join(F.broadcast(own), F.col("lang") == F.col("ref_lang"), "left").select(F.col("lang").alias("ref_lang"), F.coalesce("q_class", usual(USUAL_CLASSES)).alias("q_class"), words_.alias("q_common"))


def judged(rows: DataFrame, reference: DataFrame, max_class: float = 0.16, max_common: float = 0.15, noise: float = 1.0, min_words: int = 50, max_repeat: int = 50) -> DataFrame:
    """Adds base_failed and kept. The limit on words grows by `noise` / sqrt(n_words), as short texts are histograms of few words."""
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > max_repeat * F.col("n_words"))
    near = (F.col("class_distance") <= max_class) & (F.col("word_distance") <= max_common + noise / F.sqrt(F.greatest("n_words", F.lit(1))))
    return against(rows, reference).withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & near)


def quality_verdicts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", **limits) -> DataFrame:
    """(id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, class_distance, word_distance, kept).

    One pass over the texts (the narrow counts are checkpointed), aggregations to a row a language, joined back as at most
    five rows. Documents below the length guard are rejected and are in no reference; a language with few documents is compared
    with the usual shares of prose. Null ids and repeated rows are
    judged row by row; an empty table gives an empty result.
    """
    rows = shares(cut(features(df, id_col, text_col, lang_col)))
    return judged(rows, references(rows), **limits).select(
        F.col("doc_id").alias(id_col), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "class_distance", "word_distance", "kept"
    )


def barrier(df: DataFrame) -> DataFrame:
    """The same rows; expressions below are computed once a row, as the optimiser doesn't copy them up through a generator."""
    return df.select(F.explode(F.array(F.struct("*"))).alias("all")).select("all.*")


def keep_good(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", **limits) -> DataFrame:
    """The rows, all columns, that the rules keep: no shuffle of texts. Each text is counted once: rows and counts are written side by
    side, so the references read the narrow counts alone and the verdict reads the rows without counting again."""
    rows = written(features(df, id_col, text_col, lang_col, row=True))
    counted = rows.select("lang_key", "n_words", "n_chars", "in_class", "in_common")
    reference = cut(references(barrier(shares(counted))))
    return barrier(judged(barrier(shares(rows)), reference, **limits).select("row", "kept")).where("kept").select("row.*")
