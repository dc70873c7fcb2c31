"""Personal data: expressions propose spans, checksums confirm, context words adjust a score.

Only built-in column functions run here.  Spans are code-point ranges.

Each kind's expression is scanned once with ``split`` (the stretches between
matches) and, only in documents that have a match, once with
``regexp_extract_all`` (the matches); places follow from running sums of their
lengths, which double their reach in each pass, and context is cut from blocks
of the text, so a text with n matches costs about n log n.  Expressions use possessive repeats and a look-behind (or the end of the last
match) so that no input, however long, makes them backtrack or recurse, while
the leftmost non-overlapping matches stay those of the plain expressions.

Defined cases: null or empty text has no spans; a null id is kept as a row; rows
that repeat are answered row by row; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridbfs.llm.common import doc_text, sealed

# Expressions, context words (for, against) and base scores in per cent.
_MAILBOX = r"[A-Za-z0-9._%+-]"
_HOST = r"[A-Za-z0-9-]"


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str
    hint: str  # every match holds a match of this cheaper expression
    base: bool
    score: int
    words_for: str
    words_against: str


KINDS = (
    Kind("email", rf"(?:\G|(?<!{_MAILBOX})){_MAILBOX}++@{_HOST}++(?:\.{_HOST}++)++", "@", True, 80,
         r"mail|contact|write|reach", r"example only|noreply"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", ".", True, 60,
         r"\bip\b|host|server|address|login", r"version|release|section|chapter"),
    Kind("card", r"[0-9](?:[\x20-]?[0-9])++", "", True, 80,
         r"card|visa|credit|debit|pay", r"order|invoice|tracking|isbn"),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "+", True, 70,
         r"tel|phone|call|mobile|fax", r"order|invoice|version"),
    Kind("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
         "", False, 90, r"iban|bank|account|konto", r"serial|model"),
    Kind("ssn", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "-", False, 30,
         r"ssn|social security", r"order|part|serial"),
)
CONTEXT_CHARS = 40
CONTEXT_UP = 25
CONTEXT_DOWN = 30
KEEP_FROM = 50  # spans that the method adds need this score; base spans stay


def _digits(token: Column) -> Column:
    return F.regexp_replace(token, "[^0-9]+", "")


def luhn_ok(digits: Column) -> Column:
    """Checksum of a digit string, from the right, every second digit doubled."""
    back = F.reverse(digits)
    doubled = F.translate(back, "0123456789", "0246813579")
    total = F.aggregate(
        F.sequence(F.lit(1), F.greatest(F.length(back), F.lit(1))),
        F.lit(0),
        lambda acc, i: acc + F.when(i % 2 == 1, F.substr(back, i, F.lit(1))).otherwise(F.substr(doubled, i, F.lit(1))).cast("int"),
    )
    return total % 10 == 0


def mod97_ok(token: Column) -> Column:
    """First four characters moved to the end, letters as 10..35, remainder 1."""
    flat = F.replace(token, F.lit(" "), F.lit(""))
    turned = F.concat(F.substr(flat, F.lit(5), F.length(flat)), F.substr(flat, F.lit(1), F.lit(4)))
    rest = F.aggregate(
        F.sequence(F.lit(1), F.length(turned)),
        F.lit(0),
        lambda acc, i: F.when(
            F.ascii(F.substr(turned, i, F.lit(1))) < 58, (acc * 10 + F.ascii(F.substr(turned, i, F.lit(1))) - 48) % 97
        ).otherwise((acc * 100 + F.ascii(F.substr(turned, i, F.lit(1))) - 55) % 97),
    )
    return rest == 1


def _octets_ok(token: Column) -> Column:
    def small(part: Column) -> Column:
        bare = F.ltrim(part, F.lit("0"))
        return (F.length(bare) <= 3) & (F.concat(F.lit("0"), F.left(bare, F.lit(3))).cast("int") <= 255)

    return F.forall(F.split(token, r"\."), small)


def _valid(kind: str, token: Column) -> Column:
    digits = _digits(token)
    if kind == "ip":
        return _octets_ok(token)
    if kind == "card":
        return F.when(F.length(digits).between(14, 19), luhn_ok(digits)).otherwise(False)
    if kind == "phone":
        return F.length(digits).between(10, 15)
    if kind == "iban":
        return mod97_ok(token)
    return F.lit(True)


def _running(values: Column, combine) -> Column:
    """Running totals of an array under an associative ``combine``: each pass doubles how far back an element reaches."""
    last = F.floor(F.log2(F.greatest(F.size(values) - 1, F.lit(1)))).cast("int")

    def reach(acc: Column, k: Column) -> Column:
        back = F.call_function("shiftleft", F.lit(1), k)
        return F.transform(acc, lambda x, i: combine(x, F.coalesce(F.get(acc, i - back), F.lit(0))))

    return F.when(F.size(values) > 1, F.aggregate(F.sequence(F.lit(0), last), values, reach)).otherwise(values)


def _located(parts: Column, found: Column) -> Column:
    """array<struct<s, e, token>> from the stretches between matches and the matches."""
    ends = _running(F.transform(found, lambda x, i: F.length(F.get(parts, i)) + F.length(x)), lambda x, y: x + y)
    return F.zip_with(ends, found, lambda e, token: F.struct((e - F.length(token)).alias("s"), e.alias("e"), token.alias("token")))


BLOCK = 1024


def _blocks(text: Column) -> Column:
    """The text in blocks of ``BLOCK`` code points, so that a place is found without walking the text."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{BLOCK}}}"), F.lit(0))


def _cut(blocks: Column, begin: Column, end: Column) -> Column:
    first = F.floor(begin / BLOCK).cast("int")
    own = F.array_join(F.slice(blocks, first + 1, F.floor(end / BLOCK).cast("int") - first + 1), "")
    return F.substr(own, begin - first * BLOCK + 1, end - begin)


SPAN_TYPE = "array<struct<s:int,o:int,kind:string,e:int,score:int>>"


def _confirmed(o: int, k: Kind) -> Column:
    """The spans of one kind, from its two array columns: validated and scored."""
    parts, found = F.col(f"__p_{k.name}"), F.col(f"__f_{k.name}")

    def scored(x: Column) -> Column:
        before = F.lower(_cut(F.col("__blocks"), F.greatest(x["s"] - CONTEXT_CHARS, F.lit(0)), x["s"]))
        after = F.lower(_cut(F.col("__blocks"), x["e"], x["e"] + CONTEXT_CHARS))
        up = F.when(before.rlike(k.words_for) | after.rlike(k.words_for), CONTEXT_UP).otherwise(0)
        # a word against labels what follows it, unless a word for stands between
        down = F.when(before.rlike(f"(?s)(?:{k.words_against})(?!.*(?:{k.words_for}))"), CONTEXT_DOWN).otherwise(0)
        score = F.greatest(F.lit(0), F.least(F.lit(100), F.lit(k.score) + up - down))
        return F.struct(x["s"].alias("s"), F.lit(o).alias("o"), F.lit(k.name).alias("kind"), x["e"].alias("e"), score.alias("score"))

    spans = F.transform(F.filter(_located(parts, found), lambda x: _valid(k.name, x["token"])), scored)
    if not k.base:
        spans = F.filter(spans, lambda x: x["score"] >= KEEP_FROM)
    return F.when(F.size(found) > 0, spans).otherwise(F.array().cast(SPAN_TYPE))


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, spans): confirmed spans by start, then kind, each with its score in per cent."""
    df = doc_text(docs, id_col, text_col)
    for k in KINDS:
        no_match = F.array(F.lit(""))
        parts = F.split("text", k.pattern, -1)
        df = df.withColumn(f"__p_{k.name}", F.when(F.contains("text", F.lit(k.hint)), parts).otherwise(no_match) if k.hint else parts)
    for k in KINDS:
        found = F.regexp_extract_all("text", F.lit(k.pattern), F.lit(0))
        df = df.withColumn(f"__f_{k.name}", F.when(F.size(f"__p_{k.name}") > 1, found).otherwise(F.array().cast("array<string>")))
    some = F.size(f"__f_{KINDS[0].name}") > 0
    for k in KINDS[1:]:
        some = some | (F.size(f"__f_{k.name}") > 0)
    df = df.withColumn("__blocks", F.when(some, _blocks(F.col("text"))).otherwise(F.array().cast("array<string>")))
    lists = [_confirmed(o, k) for o, k in enumerate(KINDS)]
    return sealed(df, "doc_id", F.sort_array(F.concat(*lists)).alias("spans"))


def joined(spans: Column) -> Column:
    """kind:start:end of all spans, joined by commas."""
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) with every confirmed span replaced by its kind in brackets; overlaps merge into the first."""
    spans = find_pii(docs, id_col, text_col).select(F.col("doc_id").alias("__i"), "spans")
    both = doc_text(docs, id_col, text_col).join(spans, F.col("doc_id").eqNullSafe(F.col("__i")), "left")
    both = both.withColumn("__upto", _running(F.transform("spans", lambda x: x["e"]), F.greatest))  # end of all spans so far
    both = both.withColumn("__blocks", F.when(F.size("spans") > 0, _blocks(F.col("text"))).otherwise(F.array().cast("array<string>")))

    def piece(x: Column, i: Column) -> Column:
        at = F.when(i > 0, F.get("__upto", i - 1)).otherwise(0)
        return F.when(x["s"] >= at, F.concat(_cut(F.col("__blocks"), at, x["s"]), F.lit("["), x["kind"], F.lit("]"))).otherwise("")

    done = F.concat(F.array_join(F.transform("spans", piece), ""), _cut(F.col("__blocks"), F.element_at("__upto", -1), F.length("text")))
    return both.select("doc_id", F.when(F.size("spans") > 0, done).otherwise(F.col("text")).alias("text"))
