"""Expressions that several operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridbfs.sources.scratch import first_row

# The characters that separate words.
BLANK = r"\x20\x09-\x0D"
WORD = r"[^\x20\x09-\x0D]+"


def doc_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) with null texts empty; every other column is dropped."""
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text")
    )


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(f"({WORD})"), F.lit(1))


def sealed(df: DataFrame, *cols: Column | str) -> DataFrame:
    """``df.select(*cols)`` behind a generator of one row.

    A later filter would otherwise be pushed below the projection with every
    column replaced by its expression, so that costly expressions run again for
    each mention, inside lambdas even for each element.
    """
    return df.select(F.inline(F.array(F.struct(*cols))))


HOT_SHARE = 1000


def join_by_keys(rows: DataFrame, table: DataFrame, keys: list[str], count: str = "n", hot_share: int = HOT_SHARE, small: Column | None = None) -> DataFrame:
    """Inner join of ``rows`` with a ``table`` of one row a key, whose column ``count`` says how many rows the key has.

    Keys with more than one in ``hot_share`` of all rows are fewer than
    ``hot_share``, so they are broadcast and their rows stay where they are; only
    the rows of other keys are shuffled.  ``small`` keeps wide rows of the table
    out of the broadcast.  Both inputs are read twice, so they should be written
    tables.
    """
    total = first_row(table.agg(F.sum(count)))[0] or 0
    hot = F.col(count) * hot_share > total
    if small is not None:
        hot = hot & small
    here = rows.join(F.broadcast(table.filter(hot)), keys)
    rest = rows.join(F.broadcast(table.filter(hot).select(*keys)), keys, "left_anti").join(table.filter(~hot), keys)
    return here.unionByName(rest)
