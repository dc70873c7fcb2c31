"""Repeated runs of lines by distributed prefix doubling.

The corpus is a sequence of line ids for each document (blank lines are not
counted).  Suffixes are ranked by their first 1, 2, 4, ... lines: a rank of
2**(k+1) lines is the order of the pair (rank at a place, rank 2**k lines on).
Ranks come from a range sort of the different pairs, so they rise with the
suffixes' order; a suffix whose prefix occurs once leaves the process, which
keeps every step after the first to the repeated part of the corpus, and
doubling ends when no suffix is left.

The suffix array is held by depth: places of one rank at depth L are the
interval of suffixes whose longest common prefix has at least L lines (two
overlapping ranks give depths between powers of two).  In each interval of depth
``min_lines`` the earliest place (by document id, then line) is the original.
The others are later copies, unless they start inside the original, so a line
that repeats itself keeps its first ``min_lines`` lines.  Later copies that
follow one another beside the same original are one run.  Its length is the
longest common prefix with the original, found from the ranks of all depths by
falling powers of two; that makes it a maximal repeated run, and its lines are
deleted.  A line of ``min_words`` words or more is a run by itself.

Defined cases: null and empty texts have no lines and stay; a null id sorts
first; rows that repeat an id and text are one document (neither deletes the
other); rows that repeat an id with another text are two documents; an empty
table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridbfs.functions.ranking import ordered_keys
from gridbfs.llm.common import BLANK, WORD, doc_text, join_by_keys
from gridbfs.sources.scratch import materialize, release, temporaries

MIN_LINES = 3
MIN_WORDS = 8
_FIRST_ID = -(1 << 63)


def _doc_key(df: DataFrame) -> DataFrame:
    return df.withColumn("d", F.coalesce("doc_id", F.lit(_FIRST_ID))).withColumn("t", F.xxhash64("text"))


def line_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(d, t, i, j, h, g, w): document key, ordinal and raw index of a line, two hashes, words."""
    lines = F.filter(
        F.transform(F.split("text", "\n", -1), lambda x, j: F.struct(j.alias("j"), F.trim(x).alias("line"))),
        lambda x: x["line"].rlike(f"[^{BLANK}]"),
    )
    rows = _doc_key(doc_text(docs, id_col, text_col)).select("d", "t", F.posexplode(lines).alias("i", "x"))
    line = F.col("x.line")
    return rows.select("d", "t", "i", F.col("x.j").alias("j"), F.xxhash64(line).alias("h"), F.hash(line).alias("g"), F.regexp_count(line, F.lit(WORD)).alias("w"))


def _place() -> Column:
    return F.struct("d", "t", "i")


def _ranked(places: DataFrame, *key: str) -> DataFrame:
    """``places`` (a written table) whose key occurs more than once, with its rank r in the order of the key."""
    repeated = places.groupBy(*key).agg(F.count("*").alias("n")).filter("n > 1")
    return join_by_keys(places, ordered_keys(repeated, *key, name="r"), list(key)).drop("n")


def _rank_table(places: DataFrame, *key: str) -> DataFrame:
    """(d, t, i, r) of :func:`_ranked` as a written table; what it is made from goes."""
    with temporaries() as keep:
        out = keep(materialize(_ranked(places, *key).select("d", "t", "i", "r"), "line-ranks"))
    release(places)
    return out


def _paired(ranked: DataFrame, then: DataFrame, shift: int) -> DataFrame:
    """(d, t, i, r1, r2): rank at a place and, by ``then``, the rank ``shift`` lines on."""
    here = ranked.select("d", "t", "i", F.col("r").alias("r1"))
    there = then.select("d", "t", (F.col("i") - shift).alias("i"), F.col("r").alias("r2"))
    return here.join(there, ["d", "t", "i"])


def suffix_ranks(first: DataFrame) -> list[DataFrame]:
    """Tables (d, t, i, r) by depth 1, 2, 4, ... lines, each of the places whose prefix of that depth repeats; the last is not empty."""
    levels = [first.select("d", "t", "i", "r")]
    while True:
        pairs = materialize(_paired(levels[-1], levels[-1], 1 << (len(levels) - 1)), "line-pairs")
        ranked = _rank_table(pairs, "r1", "r2")
        if ranked.isEmpty():
            release(ranked)
            return levels
        levels.append(ranked)


def interval_ranks(levels: list[DataFrame], depth: int) -> DataFrame:
    """(d, t, i, r): places in an interval of common prefix ``depth`` and more."""
    k = depth.bit_length() - 1
    if k >= len(levels):
        return levels[0].filter("false")
    if depth == 1 << k:
        return levels[k]
    return _rank_table(materialize(_paired(levels[k], levels[k], depth - (1 << k)), "line-pairs"), "r1", "r2")


def _later(ranked: DataFrame, depth: int) -> DataFrame:
    """(d, t, i, f): places after the original f of their interval that do not start inside it; ``ranked`` is a written table."""
    firsts = materialize(ranked.groupBy("r").agg(F.min(_place()).alias("f"), F.count("*").alias("n")), "originals")
    apart = (F.col("d") != F.col("f.d")) | (F.col("t") != F.col("f.t")) | (F.col("i") - F.col("f.i") >= depth)
    return join_by_keys(ranked, firsts, ["r"]).filter(apart).select("d", "t", "i", "f")


def _common_prefix(starts: DataFrame, levels: list[DataFrame], depth: int) -> DataFrame:
    """(d, t, i, f, lines): ``starts`` with the longest common prefix of each with its original f, at least ``depth``."""
    found = materialize(starts.withColumn("lines", F.lit(depth)), "runs")
    for k in reversed(range(len(levels))):
        ranks = levels[k]
        ahead = found.groupBy("f", "lines").agg(F.count("*").alias("n"))  # an original serves many copies
        theirs = ranks.select(F.col("d").alias("fd"), F.col("t").alias("ft"), F.col("i").alias("fi"), F.col("r").alias("fr"))
        at = (F.col("f.d") == F.col("fd")) & (F.col("f.t") == F.col("ft")) & (F.col("f.i") + F.col("lines") == F.col("fi"))
        ahead = materialize(ahead.join(theirs, at, "left").select("f", "lines", "n", "fr"), "ahead")
        mine = ranks.select("d", "t", F.col("i").alias("mi"), F.col("r").alias("mr"))
        both = join_by_keys(found, ahead, ["f", "lines"]).drop("n").withColumn("mi", F.col("i") + F.col("lines"))
        longer = (F.col("mr") == F.col("fr")).eqNullSafe(F.lit(True))
        nxt = both.join(mine, ["d", "t", "mi"], "left").select("d", "t", "i", "f", (F.col("lines") + F.when(longer, 1 << k).otherwise(0)).alias("lines"))
        nxt = materialize(nxt, "runs")
        release(found, ahead)
        found = nxt
    return found


def repeated_runs(first: DataFrame, min_lines: int) -> DataFrame:
    """(d, t, i, f, lines): maximal runs of at least ``min_lines`` lines that repeat their original at f; ``first`` ranks single lines."""
    levels = suffix_ranks(first)
    later = materialize(_later(interval_ranks(levels, min_lines), min_lines), "later-copies")
    before = later.select("d", "t", (F.col("i") + 1).alias("i"), F.struct(F.col("f.d"), F.col("f.t"), (F.col("f.i") + 1).alias("i")).alias("f"))
    starts = later.join(before, ["d", "t", "i", "f"], "left_anti")  # what no run reaches from the line above
    return _common_prefix(starts, levels, min_lines)


def deletions(docs: DataFrame, min_lines: int = MIN_LINES, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(d, t, gone): raw indexes of the lines to delete, for documents that lose any; a written table, what it is made from goes."""
    with temporaries() as keep:
        lines = materialize(line_table(docs, id_col, text_col), "lines")
        with temporaries() as also:
            first = also(materialize(_ranked(lines.drop("j"), "h", "g").select("d", "t", "i", "w", "r").dropDuplicates(["d", "t", "i"]), "line-ranks"))
        single = _later(first.filter(F.col("w") >= min_words), 1).select("d", "t", "i")
        with temporaries() as also:
            found = also(repeated_runs(first, min_lines))
        runs = found.select("d", "t", F.explode(F.sequence("i", F.col("i") + F.col("lines") - 1)).alias("i"))
        gone = single.unionByName(runs).distinct()
        return keep(materialize(lines.join(gone, ["d", "t", "i"], "left_semi").groupBy("d", "t").agg(F.collect_set("j").alias("gone")), "deletions"))


def _rebuild(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        kept, runs, count = [], [], []
        for text, gone in zip(batch.column("text").to_pylist(), batch.column("gone").to_pylist(), strict=True):
            if not gone:
                kept.append(text)
                runs.append("")
                count.append(0)
                continue
            drop = set(gone)
            kept.append("\n".join(x for j, x in enumerate(text.split("\n")) if j not in drop))
            order, parts = sorted(drop), []
            for j in order:
                if parts and parts[-1][0] + parts[-1][1] == j:
                    parts[-1][1] += 1
                else:
                    parts.append([j, 1])
            runs.append(",".join(f"{a}:{n}" for a, n in parts))
            count.append(len(drop))
        yield pa.RecordBatch.from_arrays(
            [batch.column("row"), pa.array(kept, pa.string()), pa.array(count, pa.int64()), pa.array(runs, pa.string())],
            names=["row", "text", "n_deleted", "deleted_runs"],
        )


def dedup_lines(
    docs: DataFrame, min_lines: int = MIN_LINES, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()
) -> DataFrame:
    """(doc_id, *carry, text, n_deleted, deleted_runs) for every row; runs are start:length of raw line indexes."""
    gone = deletions(docs, min_lines, min_words, id_col, text_col)
    row = F.struct(F.col(id_col).cast("long").alias("doc_id"), *[F.col(c) for c in carry])
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), row.alias("row"))
    kept = _doc_key(rows).join(gone, ["d", "t"], "left").select("row", "text", "gone")
    kinds = kept.schema["row"].dataType.simpleString()
    done = kept.mapInArrow(_rebuild, f"row {kinds}, text string, n_deleted long, deleted_runs string")
    return done.select("row.*", "text", "n_deleted", "deleted_runs")
