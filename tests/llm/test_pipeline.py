"""The pipeline against plain Python versions of its stages."""

import collections
import struct
import time
import zlib
from pathlib import Path

import numpy as np
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from gridbfs.llm import line_dedup, minhash, mixing
from gridbfs.sources import scratch
from test_text_ops import WORD, brute_budgets, brute_components, brute_lines, measured, whole_tokenizer

SF = "/root/testdata/sf0.001"


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def strict(text):
    words, chars, symbols, dups, repeats = measured(text)
    lines = sum(bool(WORD.search(x)) for x in (text or "").split("\n"))
    bangs = (text or "").count("!")
    return not (
        words < 10 or 100 * repeats > 20 * words or (symbols >= 3 and 100 * symbols > 10 * words) or chars < 2 * words or chars > 20 * words
        or (dups >= 3 and 100 * dups > 30 * lines) or (bangs >= 5 and 100 * bangs > 50 * words)
    )


def brute_domain(source):
    return ("web", "books", "forums", "reference")[int(source[3:]) // 5 % 4]


def brute_mix(docs):
    """{doc_id: times} for (doc_id, text, lang, source) rows with different ids."""
    leaves = collections.defaultdict(list)
    for i, text, lang, source in docs:
        leaves[brute_domain(source), lang, source].append((i, text, len(WORD.findall(text))))
    plan = brute_budgets({leaf: sum(x[2] for x in own) for leaf, own in leaves.items()}, mixing.TARGETS)
    times = {}
    for leaf, own in leaves.items():
        total, at = sum(x[2] for x in own), 0
        epochs, rest = divmod(plan[leaf], total)

        def order(x, epochs=epochs):
            h = xxhash.xxh64_intdigest(struct.pack("<i", 42), 42)
            for part in (struct.pack("<i", epochs), struct.pack("<q", x[0]), struct.pack("<q", signed(xxhash.xxh64_intdigest(x[1].encode(), 42)))):
                h = xxhash.xxh64_intdigest(part, h)
            return h

        for i, _, n in sorted(own, key=lambda x: (order(x), x[0])):
            at += n
            times[i] = epochs + (rest > 0 and at <= rest)
    return times


def test_pipeline_matches_brute_force(spark):
    rows = [(r["doc_id"], r["text"], r["lang"], r["source"]) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    rows = [r for r in rows if strict(r[1])]
    gone = brute_lines([(i, t) for i, t, _, _ in rows], 3, 8)
    kept = []
    for i, t, lang, source in rows:
        drop = gone.get((i, t), set())
        text = "\n".join(x for j, x in enumerate(t.split("\n")) if j not in drop)
        if not drop or WORD.search(text):
            kept.append((i, text, lang, source))
    classes = brute_components([(i, t) for i, t, _, _ in kept], 5, 80)
    kept = [r for r in kept if classes[r[0]][1] == r[0]]
    times = brute_mix(kept)
    tok = whole_tokenizer()
    want = collections.Counter()
    for i, t, _, _ in kept:
        ids = np.array([*tok.encode(t, add_special_tokens=False).ids, 1], "<u4")
        for k, s in enumerate(range(0, len(ids), 4096)):
            own = ids[s : s + 4096]
            want[i, k, s, len(own), zlib.crc32(own.tobytes())] += times[i]
    want = +want
    got = corpus_pipeline.run(spark, SF).collect()
    assert collections.Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    bins = collections.defaultdict(list)
    for r in got:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for own in bins.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 4096


def test_stages_keep_the_columns(spark):
    odd = spark.createDataFrame(
        [(1, None, "en", "s", 0), (2, "", None, None, 0), (3, "w1 w2 w3 w4 w5 w6 w7 w8 w9 w10 w11", "en", "s", 3), (None, "x " * 30, "en", "s", 1)],
        "doc_id long, text string, lang string, source string, n_chars long",
    )
    clash = odd.selectExpr("*", "1 as row", "2 as copies", "3 as comp", "4 as p_doc_id", "5 as nth")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        given = odd if name == "line dedup" else clash  # lines returns the columns of documents
        assert stage(spark, given, SF).columns == given.columns
    assert corpus_pipeline.STAGES[-1][1](spark, odd, SF).count() == 4
    empty = odd.filter("false")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0


def test_disk_is_given_back(spark, tmp_path):
    """A written table leaves no shuffle files; deduplication leaves only the tables that its result reads."""
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    shuffled = lambda: {x for x in files.getAllFiles().mkString("\n").split("\n") if "/shuffle_" in x}
    setting = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    was, before = spark.conf.get(setting), shuffled()
    table = scratch.materialize(spark.range(2000).groupBy((F.col("id") % 50).alias("k")).count())
    assert scratch.first_row(table.agg(F.sum("count")))[0] == 2000
    for _ in range(50):  # executors are told, not waited for
        if not shuffled() - before:
            break
        time.sleep(0.1)
    assert not shuffled() - before and spark.conf.get(setting) == was

    root = Path(scratch.shared_root(spark).removeprefix("file://"))
    there = {x.name for x in root.iterdir()}
    docs = spark.createDataFrame([(k, "\n".join(f"line {k % 3} {j} of some text with words" for j in range(6)) + f" {k}", "en", "web") for k in range(30)], "doc_id long, text string, lang string, source string")
    assert minhash.near_duplicates(docs).count() == line_dedup.dedup_lines(docs).count() == 30
    left = sorted(x.name.rsplit("-", 1)[0] for x in root.iterdir() if x.name not in there)
    assert left == ["class-components", "deletions", "documents"]
