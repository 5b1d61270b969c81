"""URL filter: rules first, then the likelihood ratio of two character language models.

A rule names a host suffix and the beginning of a path; the longest fitting rule decides. URLs that no rule decides are
scored by two smoothed variable-order Markov models of characters, learnt from URLs that rules allow and block: each order is
interpolated with the next lower one by the diversity of what followed its context (Witten-Bell). The log-likelihood
difference a character is compared with a threshold that is calibrated on URLs that were kept out of the models.

Models and threshold count every URL that rules decide, once each. The counts are a table of character sequences, worked off by
shuffles; no task and no machine holds a whole model.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.common import map_arrow, written

#: Longest context; characters assumed in the alphabet; one decided URL in so many calibrates the threshold.
ORDER, ALPHABET, HELD = 5, 256, 5
#: Log ratios are whole multiples of 1 / SCALE, so that sums don't depend on their order.
SCALE = 1 << 32
#: Rows and characters of a block of URLs that are scored together, about.
BLOCK_ROWS, BLOCK_CHARS = 1 << 14, 1 << 22
#: Scores are ordered within bins of 1 / BINS.
BINS = 256
#: Rules are compiled into the plan; a longer list is an error, not a slow plan.
MOST_RULES = 500


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host (ASCII lower case) and path; both empty for null or without `://`."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.expr("substring(u, instr(u, '://') + 3)")).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    upper = "".join(map(chr, range(65, 91)))
    return F.translate(host, upper, upper.lower()), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def whole(url: Column, host: Column) -> Column:
    """What the models read: all that follows `://`, query and fragment too, its host in lower case; all of a URL without `://`."""
    after = F.expr("substring(u, instr(u, '://') + 3)")
    rest = F.concat(host, after.substr(F.length(host) + 1, F.length(after)))
    return F.coalesce(F.when(F.instr(url, "://") > 0, rest).otherwise(url), F.lit(""))


def rule_of(rules: Sequence[tuple[str, str]], host: Column, path: Column) -> tuple[Column, Column]:
    """The longest fitting rule and its verdict, null if none fits. `rules`: (verdict, "host/path")."""
    if len(rules) > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} rules")
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, text in sorted(rules, key=lambda r: len(r[1])):
        name, slash, rest = text.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith(slash + rest)
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(kind)).otherwise(verdict)
    return rule, verdict


class Markov:
    """Counts of characters after each context of up to `order` characters: the model of one verdict as a plain table, for few texts.
    `ratios` has the same numbers from all texts."""

    def __init__(self, texts: Sequence[str], order: int = ORDER):
        self.order, self.after = order, defaultdict(Counter)
        for t in texts:
            padded = "\x02" * order + t + "\x03"
            for i in range(order, len(padded)):
                for k in range(order + 1):
                    self.after[padded[i - k : i]][padded[i]] += 1
        self.after = {c: (n, n.total(), len(n)) for c, n in self.after.items()}

    def probability(self, context: str, char: str) -> float:
        """Interpolated over all orders from the context's suffixes that were seen."""
        p = 1.0 / ALPHABET
        for k in range(len(context) + 1):
            seen = self.after.get(context[len(context) - k :])
            if seen is None:
                break
            counts, total, kinds = seen
            p = (counts.get(char, 0) + kinds * p) / (total + kinds)
        return p


def sequences(text: str) -> Iterator[str]:
    """Each character with the `ORDER` before it, up to an end mark."""
    padded = "\x02" * ORDER + text + "\x03"
    return (padded[i - ORDER : i + 1] for i in range(ORDER, len(padded)))


def sequence_counts(texts: DataFrame) -> DataFrame:
    """(gram, allow, block): how often the sequences come in (text, verdict)."""

    def work(batches):
        for b in batches:
            found = {"allow": Counter(), "block": Counter()}
            for text, verdict in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                found[verdict].update(sequences(text))
            grams = list(found["allow"] | found["block"])
            yield pa.RecordBatch.from_arrays([pa.array(grams, pa.string()), *(pa.array([n[g] for g in grams], pa.int64()) for n in found.values())], names=["gram", "allow", "block"])

    made = map_arrow(texts.select("text", "verdict"), work, T.StructType([T.StructField("gram", T.StringType()), T.StructField("allow", T.LongType()), T.StructField("block", T.LongType())]))
    return made.groupBy("gram").agg(F.sum("allow").alias("allow"), F.sum("block").alias("block"))


def ratios(counts: DataFrame) -> DataFrame:
    """(gram, ratio) of every row of `counts`, sequences with zero counts among them: log of blocked over allowed, times SCALE.

    Counts of shorter sequences are sums over those that end in them. From the shortest up, each is interpolated with that of
    the sequence without its first character; a key has at most as many rows as there are characters.
    """
    kinds, levels = ("allow", "block"), [counts]
    for _ in range(ORDER):
        levels.append(levels[-1].groupBy(F.expr("substring(gram, 2)").alias("gram")).agg(*[F.sum(k).alias(k) for k in kinds]))
    lower = None
    for level in reversed(levels):
        context = W.partitionBy(F.expr("left(gram, length(gram) - 1)"))
        level = level.select("gram", *kinds, *[F.sum(k).over(context).alias(f"{k}_all") for k in kinds], *[F.sum((F.col(k) > 0).cast("long")).over(context).alias(f"{k}_kinds") for k in kinds])
        if lower is None:
            level = level.select("*", *[F.lit(1.0 / ALPHABET).alias(f"{k}_lower") for k in kinds])
        else:
            level = level.withColumn("tail", F.expr("substring(gram, 2)")).join(lower.select(F.col("gram").alias("tail"), *[F.col(k).alias(f"{k}_lower") for k in kinds]), "tail")
        n = lambda k, what: F.col(f"{k}_{what}")
        lower = level.select("gram", *[F.when(n(k, "all") == 0, n(k, "lower")).otherwise((F.col(k) + n(k, "kinds") * n(k, "lower")) / (n(k, "all") + n(k, "kinds"))).alias(k) for k in kinds])
    return lower.select("gram", F.round(F.log(F.col("block") / F.col("allow")) * SCALE).cast("long").alias("ratio"))


def scores(learnt: DataFrame, rows: DataFrame, blocks: int) -> DataFrame:
    """`rows` with the column score instead of text: the mean log ratio of a text's characters under the models of `learnt` (text, verdict).

    A block of rows asks for each of its sequences once, so that a sequence in all URLs is as many rows as there are blocks.
    """
    rows = rows.withColumn("block", F.pmod(F.xxhash64("id", "text"), F.lit(blocks)))
    gram, at = pa.schema([("block", pa.int64()), ("gram", pa.string())]), rows.columns.index("text")
    schema = T.StructType([*(f for f in rows.schema if f.name not in ("block", "text")), T.StructField("score", T.DoubleType())])

    def ask(key, table):
        found = {g for text in table.column(at).to_pylist() for g in sequences(text)}
        return pa.table([pa.array([key[0].as_py()] * len(found), pa.int64()), pa.array(list(found), pa.string())], schema=gram)

    def tell(table, answers):
        of = dict(zip(answers.column(1).to_pylist(), answers.column(2).to_pylist(), strict=True))
        made = [sum([of[g] for g in sequences(text)]) / SCALE / (len(text) + 1) for text in table.column(at).to_pylist()]
        return table.drop_columns(["block", "text"]).append_column("score", pa.array(made, pa.float64()))

    asked = rows.groupBy("block").applyInArrow(ask, "block long, gram string")
    zero = F.lit(0).cast("long")
    counts = sequence_counts(learnt).unionByName(asked.select("gram", zero.alias("allow"), zero.alias("block"))).groupBy("gram").agg(F.sum("allow").alias("allow"), F.sum("block").alias("block"))
    answers = asked.join(ratios(counts), "gram").select("block", "gram", "ratio")
    return rows.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(tell, schema)


def threshold(held: DataFrame) -> float:
    """The score that tells both verdicts of (verdict, score) apart best on average, half way to the next higher one; the highest of several."""
    kinds = ("allow", "block")
    marks = held.groupBy("score").agg(*[F.count_if(F.col("verdict") == k).alias(k) for k in kinds]).withColumn("bin", F.floor(F.col("score") * BINS))
    order = W.orderBy("bin")
    bins = marks.groupBy("bin").agg(*[F.sum(k).alias(f"{k}_bin") for k in kinds], F.min("score").alias("first"))
    bins = bins.select("bin", *[(F.sum(f"{k}_bin").over(order) - F.col(f"{k}_bin")).alias(f"{k}_before") for k in kinds], *[F.sum(f"{k}_bin").over(W.partitionBy()).alias(f"{k}_total") for k in kinds], F.lead("first").over(order).alias("beyond"))
    inside = W.partitionBy("bin").orderBy("score")
    marks = marks.join(bins, "bin").withColumn("to", F.coalesce(F.lead("score").over(inside), "beyond", F.col("score") + 1))
    allow, block = (F.col(f"{k}_before") + F.sum(k).over(inside) for k in kinds)
    right = allow * F.col("block_total") + (F.col("block_total") - block) * F.col("allow_total")
    return marks.select(F.struct(right.alias("right"), ((F.col("score") + F.col("to")) / 2).alias("cut")).alias("x")).agg(F.max("x")).first()[0].cut


def url_verdicts(df: DataFrame, rules: Sequence[tuple[str, str]], id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id, host, path, rule, verdict, score) of every row; score is null where a rule decides.

    The models read whole URLs after `://` with query and fragment. A URL without `://` has empty host and path and is read as it
    is; a null one is read as empty. Of the URLs that rules decide, those with a hash divisible by HELD and the smallest hash of each
    verdict calibrate the threshold, the others and the largest hash teach the models. Where rules give fewer than two URLs of
    a kind, what no rule decides is allowed. Repeated rows and null ids are kept; only two columns are read.
    """
    parsed = df.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("u"))
    host, path = host_and_path(F.col("u"))
    parsed = parsed.select("id", host.alias("host"), path.alias("path"), whole(F.col("u"), host).alias("text"))
    rule, verdict = rule_of(rules, F.col("host"), F.col("path"))
    judged = parsed.select("id", "host", "path", rule.alias("rule"), verdict.alias("verdict"), "text")
    hashed = F.xxhash64("text")
    facts = {r.verdict: r for r in judged.groupBy("verdict").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"), F.min(hashed).alias("least"), F.max(hashed).alias("most")).collect()}
    out = ["id", "host", "path", "rule", "verdict"]
    if any(k not in facts or facts[k].least == facts[k].most for k in ("allow", "block")):
        return judged.select(*out[:-1], F.coalesce("verdict", F.lit("allow")).alias("verdict"), F.lit(None).cast("double").alias("score")).withColumnRenamed("id", id_col)
    held = F.pmod(hashed, F.lit(HELD)) == 0
    for k in ("allow", "block"):
        held = (held | (hashed == facts[k].least)) & (hashed != facts[k].most)
    known = judged.where(F.col("verdict").isNotNull()).select("text", "verdict", held.alias("held")).distinct()
    # copies of a row are one row with their number
    rest = judged.where(F.col("verdict").isNull()).groupBy("id", "host", "path", "verdict", "text").agg(F.count("*").alias("n"))
    rest = rest.unionByName(known.where("held").select("text", "verdict"), allowMissingColumns=True)
    rows, chars = (sum(r[k] for r in facts.values()) for k in ("n", "chars"))
    blocks = max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), rows // BLOCK_ROWS, chars // BLOCK_CHARS)
    scored = written(scores(known.where("not held"), rest, blocks))
    cut = threshold(scored.where(F.col("verdict").isNotNull()).select("verdict", "score"))
    scored = scored.where(F.col("verdict").isNull()).select("id", "host", "path", F.when(F.col("score") > cut, "block").otherwise("allow").alias("verdict"), "score", F.explode(F.expr("sequence(1, n)")).alias("copy")).drop("copy")
    return judged.where(F.col("verdict").isNotNull()).select(*out).unionByName(scored, allowMissingColumns=True).withColumnRenamed("id", id_col)
