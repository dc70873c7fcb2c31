"""Secrets: fixed shapes, plus a randomness battery under false-discovery control.

Shapes with a known form (assignments, access keys, long hex) are always
reported.  Any other unbroken token of 20 or more characters is a candidate:

* its encoding is inferred (the smallest of twelve alphabets that holds it), which
  fixes what uniform text looks like;
* chi-squared distance from a uniform alphabet, a runs test over the upper and
  lower half of the alphabet, and the serial correlation of neighbouring symbols
  are computed, and a token that they tell from uniform text is not random;
* the null hypothesis is "wording": words, identifiers and paths, written as a
  chain of character kinds and of letter pairs.  Its p-value bounds the chance that
  wording is as much likelier under a uniform alphabet as the token is: by Markov's
  inequality that chance is at most the likelihood ratio, here of the mean over
  the alphabets.

Nothing else keeps a token out: what words, stretches of one case or missing
digits tell is in the ratio, in proportion to alphabet and length.  A token of
digits alone is as likely a number, so its ratio never speaks for a secret.

Discoveries are chosen by the step-up rule of Benjamini and Hochberg inside
classes of length, over all candidates of the table, those with a p-value of 1
included: each row counts its candidates by class.  p-values are kept as whole
numbers of minus decilogs, so each class is a histogram of at most 300 bins and
the driver reads at most 300 times the number of classes, and one row of counts.

Defined cases: null or empty text has no spans; a null id is kept as a row; rows
that repeat count as often as they occur; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridbfs.llm.common import doc_text
from gridbfs.sources.scratch import materialize

# Shapes.
ASSIGN = re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
KINDS = ("assign", "access", "hex", "random")

# Alphabets in their natural order.
UPPER, DIGITS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
LOWER = UPPER.lower()
ALPHABETS = (
    ("hex", DIGITS + "abcdef"),
    ("HEX", DIGITS + "ABCDEF"),
    ("lower26", LOWER),
    ("upper26", UPPER),
    ("base32", UPPER + "234567"),
    ("lower36", LOWER + DIGITS),
    ("upper36", UPPER + DIGITS),
    ("letters", UPPER + LOWER),
    ("alnum", UPPER + LOWER + DIGITS),
    ("base64", UPPER + LOWER + DIGITS + "+/"),
    ("base64url", UPPER + LOWER + DIGITS + "-_"),
    ("any", UPPER + LOWER + DIGITS + "+/-_="),
)

# Wording.  Minus ten times the logarithm (base 10), as a digit of base 36, of the chance of each letter a..z at the
# start of a stretch (first row) and after each letter (next rows), counted half in
# the sf0.1 documents (made-up prose of four languages) and half in the standard library of Python.
LETTER_COSTS = (
    "bgcc9ghhdmldeccegecbfhjntp", "ihccipiqdpnbe9kgoaa9ajolkw", "bpko5potdhv7pp8psghndwuuft", "ctlocrv59xffor7pxhkchtwyoz",
    "alng5ipl9swipk7qqifghuoqnz", "blfdfkkncrqdh8ijk7adgkngoi", "bkkkbcmn6zpcnl8iubfecoqwkp", "7jlq4piddznflfgjvbdfgnpwrn",
    "7gks5tkfczkgnhbkrgebjkkyql", "fkbg9khsmsqff69jnheaqjvmzh", "1tljcsrykunspqekznbsflszvz", "goll2olqcuugljkitndkghgxpx",
    "ankg5mpv9ss8npbmsnfgeptycx", "8hqn4sts8zsihibcwrhngvvvnz", "bidaajajeolhjhcilhd7ginpro", "hifdkijwenmee6ifo9ag9lhqxv",
    "6pnk8crifzqcqpafwahccqtxfv", "tvwnysxztzkgpmrswooq0utzzz", "9igi5ohkbqiigiblpcddhknyip", "dk9j8njcblkhhndfihd6eppvkz",
    "amjp7oq77zqkmndjsafgjooufg", "eihj5jnogzrde8hfncfbqmuazr", "7qmr3qpu7zzrlpcrzpnnwxsysz", "9qnmaoq58zolpfcrubfouursxz",
    "bobo7nvpczxfeqcahem7uhtpju", "fjkgbnmigzweede5yib9qrgsnl", "bhfl5vilfllihuhjkiig5mzzql",
)
# chance of a lower-case letter, upper-case letter, digit, other symbol after each of them, counted in program text; the last row starts
KIND_CHANCES = ((0.893, 0.029, 0.008, 0.07), (0.385, 0.549, 0.014, 0.052), (0.16, 0.032, 0.707, 0.101), (0.818, 0.115, 0.034, 0.033), (0.25, 0.25, 0.25, 0.25))
OTHERS = "+/-_="
FALSE_DISCOVERIES = 0.01
LENGTH_CLASSES = (32, 48, 64, 128)
MOST_DECILOGS = 300
TWO_SIDED = 3.5  # standard deviations at which the tests reject


def encoding_of(token: str) -> tuple[str, str]:
    used = set(token)
    for name, alphabet in ALPHABETS:
        if used <= set(alphabet):
            return name, alphabet
    return ALPHABETS[-1]


def chi_squared(codes: list[int], m: int) -> float:
    counts: dict[int, int] = {}
    for c in codes:
        counts[c] = counts.get(c, 0) + 1
    mean = len(codes) / m
    return sum(k * k for k in counts.values()) / mean - len(codes)


def runs_z(codes: list[int], m: int) -> float:
    high = [c >= m // 2 for c in codes]
    n1 = sum(high)
    n2 = len(high) - n1
    if not n1 or not n2:
        return math.inf
    n = n1 + n2
    runs = 1 + sum(a != b for a, b in zip(high, high[1:], strict=False))
    mean = 1 + 2 * n1 * n2 / n
    var = (mean - 1) * (mean - 2) / (n - 1)
    return (runs - mean) / math.sqrt(var) if var > 0 else math.inf


def serial_z(codes: list[int]) -> float:
    n = len(codes)
    mean = sum(codes) / n
    dev = [c - mean for c in codes]
    var = sum(d * d for d in dev)
    if not var:
        return math.inf
    r = sum(a * b for a, b in zip(dev, dev[1:], strict=False)) / var
    return (r + 1 / n) * math.sqrt(n)


def uniform_z(chi2: float, m: int) -> float:
    """Chi-squared (m-1 degrees) of uniform text in standard deviations, by its cube-root normal form."""
    spread = 2 / (9 * (m - 1))
    return ((max(chi2, 0) / (m - 1)) ** (1 / 3) - (1 - spread)) / math.sqrt(spread)


def _letter_logs() -> list[list[float]]:
    chances = [[10 ** (-int(c, 36) / 10) for c in row] for row in LETTER_COSTS]
    return [[math.log10(x / sum(row)) for x in row] for row in chances]


_LETTER_LOGS = _letter_logs()
_KIND_LOGS = [[math.log10(x) for x in row] for row in KIND_CHANCES]


def wording_log(body: str) -> float:
    """Logarithm (base 10) of the chance of a token as wording; a capital after a small letter starts a stretch."""
    total, kind, letter = 0.0, 4, 0
    for c in body:
        before = kind
        kind = 0 if c in LOWER else 1 if c in UPPER else 2 if c in DIGITS else 3
        total += _KIND_LOGS[before][kind]
        if kind < 2:
            now = LOWER.index(c.lower())
            total += _LETTER_LOGS[0 if (before, kind) == (0, 1) else letter][now]
            letter = now + 1
        else:
            total -= math.log10(len(DIGITS) if kind == 2 else len(OTHERS))
            letter = 0
    return total


def battery(token: str) -> int:
    """Minus ten times the logarithm (base 10) of the token's p-value under wording; 0 if it is not random."""
    body = token.rstrip("=")
    _, alphabet = encoding_of(body)
    m, n = len(alphabet), len(body)
    if n < 20:
        return 0
    codes = [alphabet.index(c) for c in body]
    if uniform_z(chi_squared(codes, m), m) > TWO_SIDED or abs(runs_z(codes, m)) > TWO_SIDED or abs(serial_z(codes)) > TWO_SIDED:
        return 0
    log_p = wording_log(body) + n * math.log10(m) + math.log10(len(ALPHABETS))
    return max(0, min(MOST_DECILOGS, int(-10 * log_p)))


def length_class(n: int) -> int:
    return sum(n >= x for x in LENGTH_CLASSES)


_SPAN = pa.struct([("s", pa.int32()), ("o", pa.int32()), ("e", pa.int32()), ("len_class", pa.int32()), ("evidence", pa.int32())])
SPAN_DDL = "array<struct<s:int,o:int,e:int,len_class:int,evidence:int>>"


def shapes(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the fixed shapes."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m.group(1)) >= 6]
    out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)] if "AKIA" in text else []
    return out + [(m.start(), 2, m.end()) for m in HEX.finditer(text)]


def covered(spans: list[tuple[int, int, int]]) -> list[list[int]]:
    """[start, end] of the union of spans, by start."""
    out: list[list[int]] = []
    for s, _, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return out


def _scan(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        spans, tried = [], []
        for text in batch.column(1).to_pylist():
            text = text or ""
            base = shapes(text)
            found = [(s, o, e, -1, 0) for s, o, e in base]
            counts = [0] * (len(LENGTH_CLASSES) + 1)
            taken, at = covered(base), 0
            for m in CANDIDATE.finditer(text):
                s, e = m.span()
                while at < len(taken) and taken[at][1] <= s:
                    at += 1
                if at < len(taken) and taken[at][0] < e:
                    continue  # already reported by its shape
                counts[length_class(e - s)] += 1
                if evidence := battery(m.group()):
                    found.append((s, 3, e, length_class(e - s), evidence))
            spans.append([dict(zip(("s", "o", "e", "len_class", "evidence"), x, strict=True)) for x in sorted(found)])
            tried.append(counts)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(spans, pa.list_(_SPAN)), pa.array(tried, pa.list_(pa.int64()))], names=["doc_id", "spans", "tried"]
        )


def thresholds(scanned: DataFrame, q: float = FALSE_DISCOVERIES) -> dict[int, int]:
    """Smallest accepted evidence for each class of length (step-up rule); classes without discoveries are absent."""
    bins = (
        scanned.select(F.explode("spans").alias("x")).filter("x.o = 3")
        .groupBy("x.len_class", "x.evidence").agg(F.count("*").alias("n")).collect()
    )
    classes = range(len(LENGTH_CLASSES) + 1)
    totals = scanned.agg(*[F.sum(F.get("tried", F.lit(c))).alias(str(c)) for c in classes]).first()
    out: dict[int, int] = {}
    for c in {b["len_class"] for b in bins}:
        own = sorted(((b["evidence"], b["n"]) for b in bins if b["len_class"] == c), reverse=True)
        total, above = totals[c], 0
        for evidence, n in own:
            above += n
            if 10 ** (-evidence / 10) <= q * above / total:
                out[c] = evidence
    return out


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, spans): fixed shapes and accepted random tokens, by start and kind."""
    scanned = materialize(doc_text(docs, id_col, text_col).mapInArrow(_scan, f"doc_id long, spans {SPAN_DDL}, tried array<long>"), "secret-scan")
    limits = thresholds(scanned)

    def passes(x: Column) -> Column:
        ok = x["o"] < 3
        for c, evidence in limits.items():
            ok = ok | ((x["len_class"] == c) & (x["evidence"] >= evidence))
        return ok

    return scanned.select("doc_id", F.filter("spans", passes).alias("spans"))


def joined(spans: Column) -> Column:
    name = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(name, x["o"]), x["s"].cast("string"), x["e"].cast("string"))), ",")
