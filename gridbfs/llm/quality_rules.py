"""Quality rules as a bitmask ledger.

Every rule is evaluated once for each document; the ledger keeps the
measurements and one bit for each failed rule.  Policies are versioned masks
over those bits, so a new policy, or an ablation that leaves a rule out, never
reads a text again.

Only built-in column functions run here.  Defined cases: a null or empty text has
no words and fails the rule on too few words; a null id is kept as a row; rows
that repeat are judged one by one; an empty table gives an empty ledger.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridbfs.llm.common import BLANK, doc_text, sealed, words_of

WINDOW_WORDS = 5


@dataclass(frozen=True)
class Rule:
    bit: int
    name: str
    fails: Column


def rules() -> tuple[Rule, ...]:
    """Fixed thresholds over the ledger's measurements (integers only)."""
    c = F.col
    return (
        Rule(0, "too_few_words", c("n_words") < 10),
        Rule(1, "repeated_windows", c("n_repeat_words") * 100 > c("n_words") * 20),
        Rule(2, "many_symbols", (c("n_symbols") >= 3) & (c("n_symbols") * 100 > c("n_words") * 10)),
        Rule(3, "odd_word_length", (c("word_chars") < c("n_words") * 2) | (c("word_chars") > c("n_words") * 20)),
        Rule(4, "repeated_lines", (c("n_dup_lines") >= 3) & (c("n_dup_lines") * 100 > c("n_lines") * 30)),
        Rule(5, "shouting", (c("n_bangs") >= 5) & (c("n_bangs") * 100 > c("n_words") * 50)),
    )


BASE_MASK = 0b000011
#: Policy name and version to the mask of the rules that reject a document.
POLICIES = {("base", 1): BASE_MASK, ("strict", 1): 0b011111, ("strict", 2): 0b111111}
DEFAULT_POLICY = ("strict", 2)


def _window_hashes(words: Column) -> Column:
    """64-bit hashes of all windows of five words.

    Texts without a repeated hash, the usual case, stop at a hash-set count; the
    others sort (hash, place) pairs and add up the covered stretches.
    """
    n = F.size(words)
    windows = F.transform(
        F.sequence(F.lit(0), n - WINDOW_WORDS), lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(WINDOW_WORDS)])
    )
    return F.when(n >= WINDOW_WORDS, windows).otherwise(F.array().cast("array<bigint>"))


def _covered(pairs: Column) -> Column:
    """``pairs``: sorted array<struct<h, i>>; words covered by windows whose hash repeats."""
    places = F.sort_array(
        F.transform(
            F.filter(
                pairs,
                lambda p, j: ((j > 0) & (F.get(pairs, j - 1)["h"] == p["h"])) | F.coalesce(F.get(pairs, j + 1)["h"] == p["h"], F.lit(False)),
            ),
            lambda p: p["i"],
        )
    )
    zero = F.struct(F.lit(0).cast("long").alias("total"), F.lit(0).alias("until"))
    return F.aggregate(
        places, zero,
        lambda a, p: F.struct((a["total"] + (p + WINDOW_WORDS - F.greatest(p, a["until"]))).alias("total"), (p + WINDOW_WORDS).alias("until")),
    )["total"]


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: bool = False) -> DataFrame:
    """The ledger's measurements, one row for each document; with ``carry`` the input row goes along as ``row``."""
    df = doc_text(docs, id_col, text_col)
    if carry:
        df = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(text_col, F.lit("")).alias("text"), F.struct(*[F.col(c) for c in docs.columns]).alias("row"))
    df = df.withColumn("__w", words_of(F.col("text")))
    df = df.withColumn("__h", _window_hashes(F.col("__w")))
    df = df.withColumn("__l", F.filter(F.split("text", "\n", -1), lambda x: x.rlike(f"[^{BLANK}]")))
    df = df.withColumn("__d", F.size("__h") > F.size(F.array_distinct("__h")))
    pairs = F.when(F.col("__d"), F.sort_array(F.transform("__h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))))
    df = df.withColumn("__s", pairs)
    symbols = F.length(F.regexp_replace("text", r"[^#*$%&|<>]+", ""))
    return sealed(
        df,
        "doc_id",
        F.size("__w").cast("long").alias("n_words"),
        F.length(F.array_join("__w", "")).cast("long").alias("word_chars"),
        symbols.cast("long").alias("n_symbols"),
        (F.size("__l") - F.size(F.array_distinct("__l"))).cast("long").alias("n_dup_lines"),
        F.when(F.col("__d"), _covered(F.col("__s"))).otherwise(F.lit(0)).cast("long").alias("n_repeat_words"),
        F.size("__l").cast("long").alias("n_lines"),
        (F.length("text") - F.length(F.replace("text", F.lit("!"), F.lit("")))).cast("long").alias("n_bangs"),
        *(["row"] if carry else []),
    )


def ledger(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: bool = False) -> DataFrame:
    """Measurements plus ``failures``, the bits of all failed rules."""
    bits = F.lit(0).cast("long")
    for r in rules():
        bits = bits.bitwiseOR(F.when(r.fails, F.lit(1 << r.bit)).otherwise(F.lit(0)).cast("long"))
    return measure(docs, id_col, text_col, carry).withColumn("failures", bits)


def apply_policy(book: DataFrame, policy: tuple[str, int] = DEFAULT_POLICY) -> DataFrame:
    """The ledger with ``kept``: no failed rule is in the policy's mask."""
    return book.withColumn("kept", F.col("failures").bitwiseAND(F.lit(POLICIES[policy]).cast("long")) == 0)


def ablations(book: DataFrame, policy: tuple[str, int] = DEFAULT_POLICY) -> DataFrame:
    """For each rule of a policy: documents that fail it, that fail it alone, and that the policy without it keeps.

    The ledger shrinks to one row for each failure mask before rules are crossed in.
    """
    mask = POLICIES[policy]
    masks = book.groupBy(F.col("failures").bitwiseAND(F.lit(mask).cast("long")).alias("m")).agg(F.count("*").alias("n"))
    parts = [F.struct(F.lit(r.name).alias("rule"), F.lit(1 << r.bit).cast("long").alias("bit")) for r in rules() if mask >> r.bit & 1]
    per_rule = masks.select("m", "n", F.explode(F.array(*parts)).alias("r"))
    fails = per_rule.m.bitwiseAND(F.col("r.bit")) != 0
    return per_rule.groupBy(F.col("r.rule").alias("rule")).agg(
        F.sum(F.when(fails, F.col("n")).otherwise(0)).alias("failed"),
        F.sum(F.when(F.col("m") == F.col("r.bit"), F.col("n")).otherwise(0)).alias("failed_alone"),
        F.sum(F.when(F.col("m").bitwiseAND(F.bitwise_not(F.col("r.bit"))) == 0, F.col("n")).otherwise(0)).alias("kept_without"),
    )


def passing(docs: DataFrame, policy: tuple[str, int] = DEFAULT_POLICY) -> DataFrame:
    """The rows of ``docs`` that a policy keeps, columns unchanged, in one pass without a join."""
    return apply_policy(ledger(docs, carry=True), policy).filter("kept").select("row.*")
