import collections
import hashlib
import re
import zlib

import numpy as np
import pytest
import xxhash

from gridbfs.llm import content_sort, line_dedup, minhash, mixing, packing, quality_cnn, quality_rules, queries, sharding

SF = "/root/testdata/sf0.01"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = {c: c + 32 for c in range(65, 91)}
ODD = [
    (0, None), (1, ""), (2, " \n\t "), (3, "one"), (4, "Two words"), (5, "two WORDS"), (6, "É é a b c d e f g h"), (7, "é é a b c d e f g h"),
    (8, "a b c d e f g h i j k l m n o p"), (8, "a b c d e f g h i j k l m n o p"), (9, "A b c d e f g h i j k l m n o p"), (None, "x y z"),
    (10, "w " * 60_000), (11, "line one is here\n" * 30), (12, "😀 b c d e f g h i j k <|endoftext|> Σας ΑΣ ſ İ don't it's 12ab _x_"),
]


@pytest.fixture(scope="module")
def docs(spark):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en", "s", "clash", 1) for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, t string, n long")


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string")


# --------------------------------------------------------------- quality rules


def repeat_words(words):
    grams = collections.defaultdict(list)
    for i in range(len(words) - 4):
        grams[tuple(words[i : i + 5])].append(i)
    return len({i + j for at in grams.values() if len(at) > 1 for i in at for j in range(5)})


def measured(text):
    words = WORD.findall(text or "")
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), repeat_words(words)


def test_rules_match_brute_force(spark, docs, odd):
    for r in queries.op5_quality_rules(spark, SF).collect():
        want = measured(docs[r["doc_id"]])
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want
        failed = want[0] < 10 or 100 * want[4] > 20 * want[0]
        assert r["base_failed"] == failed and not (failed and r["kept"])
    got = collections.Counter((r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in quality_rules.measure(odd).collect())
    assert got == collections.Counter(measured(t) for _, t in ODD)


def test_rules_keep_labelled_quality(spark):
    book = {r["doc_id"]: r["kept"] for r in queries.op5_quality_rules(spark, SF).collect()}
    labels = spark.read.parquet(f"{SF}/labels.parquet").collect()
    bad = [book[r["doc_id"]] for r in labels if r["quality"] == 0]
    good = [book[r["doc_id"]] for r in labels if r["quality"] == 1]
    assert sum(good) / len(good) > 0.95 and sum(bad) / len(bad) < 0.5


def test_policies_and_ablations(spark, odd, empty):
    book = quality_rules.ledger(odd)
    rows = quality_rules.apply_policy(book, ("base", 1)).collect()
    assert all(r["kept"] == (r["failures"] & 3 == 0) for r in rows)
    table = {r["rule"]: r for r in quality_rules.ablations(book).collect()}
    kept = sum(r["kept"] for r in quality_rules.apply_policy(book).collect())
    for rule in quality_rules.rules():
        r = table[rule.name]
        assert r["failed"] == sum(x["failures"] >> rule.bit & 1 for x in rows)
        assert r["kept_without"] == kept + r["failed_alone"]
    assert quality_rules.ledger(empty).count() == 0
    assert quality_rules.passing(odd).columns == odd.columns


# --------------------------------------------------------------- exact copies


def test_content_sort(spark, docs, odd, empty):
    groups = collections.defaultdict(list)
    for i, t in docs.items():
        groups[(t or "").translate(LOWER)].append(i)
    got = {r["doc_id"]: r for r in queries.op8_content_sort(spark, SF).collect()}
    assert len(got) == len(docs)
    for norm, ids in groups.items():
        for i in ids:
            r = got[i]
            assert (r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) == (max(ids), len(ids), i == max(ids), hashlib.sha256(norm.encode()).hexdigest())
    rows = content_sort.exact_dedup(odd, keep="smallest").collect()
    assert len(rows) == len(ODD)
    by = {r["doc_id"]: r for r in rows}
    assert by[0]["group_size"] == 2 and by[1]["keep_id"] == 0 and by[5]["keep_id"] == 4 and by[7]["group_size"] == 1
    assert by[9]["group_size"] == 3 and by[None]["kept"]
    assert content_sort.exact_dedup(empty).count() == 0


# --------------------------------------------------------------- near copies


def brute_components(rows, width, num):
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").translate(LOWER))
        sets.setdefault(i, set()).update({tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    post = collections.defaultdict(list)
    for i, s in sets.items():
        for g in s:
            post[g].append(i)
    common = collections.Counter()
    for at in post.values():
        for k, a in enumerate(at):
            for b in at[:k]:
                common[a, b] += 1
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for (a, b), c in common.items():
        if 100 * c >= num * (len(sets[a]) + len(sets[b]) - c):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {i: (len(s), find(i)) for i, s in sets.items()}


def test_minhash_components(spark, docs):
    want = brute_components(docs.items(), 3, 85)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in queries.op2_minhash(spark, SF).collect()}
    assert got == want


def test_minhash_odd(spark, odd, empty):
    rows = minhash.near_duplicates(odd, width=5, percent=80).collect()
    assert len(rows) == len(ODD)
    want = brute_components([(i, t) for i, t in ODD if i is not None], 5, 80)
    for r in rows:
        if r["doc_id"] is not None:
            assert (r["n_shingles"], r["component_id"]) == want[r["doc_id"]], r
        else:
            assert r["component_id"] is None and r["kept"]
    assert minhash.near_duplicates(empty).count() == 0


def test_minhash_chain_of_near_copies(spark):
    base = [f"w{i}" for i in range(120)]
    rows = []
    for k in range(60):  # each differs from the next by a little, the ends by much
        rows.append((k, " ".join(w if i >= 2 * k else f"x{i}" for i, w in enumerate(base))))
    rows += [(1000 + k, " ".join(f"y{k}_{i}" for i in range(50)) + " " + " ".join(base[:40])) for k in range(40)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85).collect()}
    assert got == brute_components(rows, 3, 85)


def test_minhash_group_around_the_threshold(spark):
    rng = np.random.default_rng(4)
    base = [f"w{i}" for i in range(150)]
    rows = []
    for k in range(260):  # pairs on both sides of 0.85; words come from few, so that edits coincide
        words = list(base)
        for at in rng.choice(150, int(rng.integers(1, 8)), replace=False):
            words[at] = f"z{rng.integers(4)}"
        rows.append((k, " ".join(words)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.near_duplicates(docs, 3, 85).collect()}
    want = brute_components(rows, 3, 85)
    assert len({c for _, c in want.values()}) > 10
    assert got == want


# --------------------------------------------------------------- shards


def smallest_capacity(sizes, n):
    low, high = max(sizes), sum(sizes)
    while low < high:
        mid, used, at = (low + high) // 2, 1, 0
        for s in sizes:
            if at + s > mid:
                used, at = used + 1, 0
            at += s
        low, high = (low, mid) if used <= n else (mid + 1, high)
    return low


def test_fill_is_minimax():
    rng = np.random.default_rng(1)
    for n in (1, 2, 5, 24):
        for size in (1, 3, 24, 200):
            sizes = rng.integers(1, 50, size).tolist()
            capacity, reached = sharding.smallest_capacity([sharding.Range(k, 64, x, True) for k, x in enumerate(sizes)], n)
            assert capacity == max(np.diff([0, *reached])) == smallest_capacity(sizes, n) and reached[-1] == sum(sizes)
    assert sharding.smallest_capacity([], 3) == (0, [0, 0, 0])


def group_sizes(texts):
    sizes = collections.Counter()
    for t in texts:
        sizes[xxhash.xxh64_intdigest((t or "").encode(), 42)] += len((t or "").encode()) + 8
    return [x for _, x in sorted(sizes.items())]


@pytest.mark.parametrize(("first_bits", "finer_bits", "near"), [(16, 6, 8), (2, 2, 0)])
def test_sharding_equals_brute_capacity(spark, docs, monkeypatch, first_bits, finer_bits, near):
    for name, value in (("FIRST_BITS", first_bits), ("FINER_BITS", finer_bits), ("NEAR", near)):
        monkeypatch.setattr(sharding, name, value)
    rows = [*docs.values(), *["the same text " * 40] * 300]
    table = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    for n in (7, 24):
        load = collections.Counter()
        for r in sharding.shard_by_bytes(table, n).collect():
            load[r["shard"]] += r["size"]
        assert max(load.values()) == smallest_capacity(group_sizes(rows), n)


def test_sharding(spark, docs, odd, empty):
    rows = queries.op4_sharding(spark, SF).collect()
    assert sorted(r["doc_id"] for r in rows) == sorted(docs)
    slots, shard_of, load = collections.defaultdict(list), {}, collections.Counter()
    for r in rows:
        t = docs[r["doc_id"]] or ""
        assert r["size"] == len(t.encode()) + 8 and r["text_crc32"] == zlib.crc32(t.encode()) and 0 <= r["shard"] < 24
        assert shard_of.setdefault(t, r["shard"]) == r["shard"]
        slots[r["shard"]].append(r["slot"])
        load[r["shard"]] += r["size"]
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert max(load.values()) == smallest_capacity(group_sizes(docs.values()), 24)
    assert sharding.shard_by_bytes(odd, 5).count() == len(ODD)
    assert sharding.shard_by_bytes(empty).count() == 0


# --------------------------------------------------------------- mixing


def brute_budgets(leaves, mix, budget=None):
    """{leaf: budget} of {leaf: tokens}: usable limits bottom-up, then shares top-down, sibling by sibling."""

    def weights(kids, tokens):
        named = {k: mix.weights[k] for k in kids if k in mix.weights}
        left = max(0.0, 1 - sum(named.values()))
        own = {k: float(tokens[k]) ** mix.temperature for k in kids if k not in named}
        return named | {k: left * x / sum(own.values()) if sum(own.values()) else 0.0 for k, x in own.items()}

    tokens, kids = collections.Counter(), collections.defaultdict(set)
    for leaf, n in leaves.items():
        for d in range(4):
            tokens[leaf[:d]] += n
            if d:
                kids[leaf[: d - 1]].add(leaf[:d])
    weight = {k: w for own in kids.values() for k, w in weights(own, tokens).items()}

    def limit(path):
        if path and weight[path] <= 0:
            return 0
        return tokens[path] * mix.max_epochs if len(path) == 3 else sum(limit(k) for k in kids[path])

    def split(path, have):
        if len(path) == 3:
            return {path: int(have + 1e-6)}
        todo, given = {k for k in kids[path] if weight[k] > 0 and limit(k) > 0}, dict.fromkeys(kids[path], 0.0)
        while todo:
            total = sum(weight[k] for k in todo)
            full = {k for k in todo if have * weight[k] / total >= limit(k)}
            if not full:
                given |= {k: have * weight[k] / total for k in todo}
                break
            given |= {k: limit(k) for k in full}
            have -= sum(limit(k) for k in full)
            todo -= full
        return {leaf: x for k, v in given.items() for leaf, x in split(k, v).items()}

    return split((), min(mix.share * tokens[()] if budget is None else budget, limit(())))


def spark_budgets(spark, leaves, mix, budget=None):
    table = spark.createDataFrame([(*k, n, 1) for k, n in leaves.items()], "domain string, lang string, source string, tokens long, n long")
    return {(r["domain"], r["lang"], r["source"]): r["budget"] for r in mixing.budgets(table, mix, budget).collect()}


def test_budgets(spark):
    leaves = {("d", "en", "s1"): 100, ("d", "en", "s2"): 100, ("d", "fr", "s3"): 1000}
    mix = mixing.Mix(weights={("d", "en"): 1, ("d", "fr"): 1, ("d", "en", "s1"): 9, ("d", "en", "s2"): 1}, max_epochs=1, share=0.25)
    # en may have 150 of 300; s1 can use 100 of its 135, the rest stays with its sibling
    assert spark_budgets(spark, leaves, mix) == {("d", "en", "s1"): 100, ("d", "en", "s2"): 50, ("d", "fr", "s3"): 150}
    # a zero weight takes its leaf out of what the parent can use, so the sibling language gets the rest
    leaves = {("t", "en", "a"): 1000, ("t", "en", "b"): 10, ("t", "de", "c"): 1000}
    mix = mixing.Mix(weights={("t", "en", "a"): 0.0})
    got = spark_budgets(spark, leaves, mix)
    assert got == brute_budgets(leaves, mix) == {("t", "en", "a"): 0, ("t", "en", "b"): 20, ("t", "de", "c"): 1789}
    rng = np.random.default_rng(5)
    many = {(f"d{rng.integers(3)}", f"l{rng.integers(4)}", f"s{k}"): int(rng.integers(0, 5000)) for k in range(300)}
    mix = mixing.Mix(weights={("d0",): 0.7, ("d1",): 0.1, ("d0", "l1"): 0.9, ("d2", "l2"): 0.0, ("d1", "l1", "s7"): 0.5})
    want, got = brute_budgets(many, mix), spark_budgets(spark, many, mix)
    assert all(abs(want[k] - got[k]) <= 1 for k in many) and sum(got.values()) > 0.89 * sum(many.values()) - 300


def test_mixing_takes_prefixes(spark, odd, empty):
    rows = queries.op6_mixing(spark, SF).collect()
    have, used = collections.Counter(), collections.Counter()
    for r in rows:
        leaf = (r["domain"], r["lang"], r["source"])
        have[leaf] += r["tokens"]
        used[leaf] += r["tokens"] * r["times"]
        assert 0 <= r["times"] <= 2
    assert {k[0] for k in have} == {"web", "books", "forums", "reference"}
    plan = brute_budgets(have, mixing.TARGETS)
    longest = {leaf: max(r["tokens"] for r in rows if (r["domain"], r["lang"], r["source"]) == leaf) for leaf in have}
    for leaf, budget in plan.items():
        assert budget - 2 * longest[leaf] <= used[leaf] <= budget + 1
    mixed = mixing.mix_sources(odd)
    assert mixed.count() == len(ODD)
    assert mixing.take(odd, mixed).columns == odd.columns
    assert mixing.mix_sources(empty).count() == 0


def test_mixing_shares_copies_among_equal_rows(spark):
    rows = [(1, "a b c", "en", "s1", k) for k in range(7)] + [(k, "d e f", "en", "s1", 0) for k in range(10, 13)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, row int").repartition(3)
    mix = mixing.Mix(share=0.75)
    chosen = mixing.mix_sources(docs, mix)
    got = mixing.take(docs, chosen)
    assert got.columns == docs.columns
    assert got.count() == chosen.agg({"times": "sum"}).first()[0] == 7  # 22 of 30 tokens
    per_row = collections.Counter(r["row"] for r in got.filter("doc_id = 1").collect())
    assert max(per_row.values()) <= 1


# --------------------------------------------------------------- lines


def brute_lines(rows, m, min_words):
    """{(doc_id, text): raw lines to delete}: maximal runs against the original of their first ``m`` lines, by extension line by line."""
    seqs = {}
    for i, t in rows:
        raw = (t or "").split("\n")
        seqs[i, t or ""] = [(j, x.strip(" ")) for j, x in enumerate(raw) if WORD.search(x)]
    gone = collections.defaultdict(set)
    seen = set()
    originals = {}
    for key in sorted(seqs, key=lambda k: (k[0] is not None, k[0] or 0)):
        seq = seqs[key]
        for p in range(len(seq)):
            if len(WORD.findall(seq[p][1])) >= min_words:
                if seq[p][1] in seen:
                    gone[key].add(seq[p][0])
                seen.add(seq[p][1])
        for p in range(len(seq) - m + 1):
            own, at = originals.setdefault(tuple(x for _, x in seq[p : p + m]), (key, p))
            if own == key and p - at < m:
                continue
            other, n = seqs[own], 0
            while p + n < len(seq) and at + n < len(other) and seq[p + n][1] == other[at + n][1]:
                n += 1
            gone[key].update(j for j, _ in seq[p : p + n])
    return gone


@pytest.mark.parametrize(("m", "words"), [(3, 8), (5, 1000)])
def test_line_dedup(spark, m, words):
    small = "/root/testdata/sf0.001/documents.parquet"
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(small).collect()}
    want = brute_lines(docs.items(), m, words)
    for r in line_dedup.dedup_lines(spark.read.parquet(small), m, words).collect():
        text = docs[r["doc_id"]] or ""
        gone = want.get((r["doc_id"], text), set())
        assert r["n_deleted"] == len(gone)
        assert r["text"] == "\n".join(x for j, x in enumerate(text.split("\n")) if j not in gone)


def test_line_dedup_odd(spark, odd, empty):
    rows = line_dedup.dedup_lines(odd).collect()
    assert len(rows) == len(ODD)
    by = collections.defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
    assert [r["n_deleted"] for r in by[8]] == [0, 0] and by[11][0]["n_deleted"] == 27  # equal lines keep one run of three
    assert line_dedup.dedup_lines(empty).count() == 0


def test_line_runs_and_overlaps(spark):
    run = [f"line {k}" for k in range(12)]
    texts = {
        1: ["x1", *run, "x2"], 2: ["y1", *run[2:9], "y2", *run[:2]], 3: ["p", "q"] * 4, 4: ["a"] * 4, 5: ["a"] * 9, 6: [*run[5:], "p", "q", "p", "q", "p"],
        7: ["x1", *run, "x2"],
    }
    docs = spark.createDataFrame([(i, "\n".join(x)) for i, x in texts.items()], "doc_id long, text string")
    got = {r["doc_id"]: (r["n_deleted"], r["deleted_runs"]) for r in line_dedup.dedup_lines(docs, 3, 99).collect()}
    want = brute_lines([(i, "\n".join(x)) for i, x in texts.items()], 3, 99)
    assert {i: n for i, (n, _) in got.items()} == {i: len(want.get((i, "\n".join(x)), ())) for i, x in texts.items()}
    assert got[2] == (7, "1:7") and got[3] == (4, "4:4") and got[4] == (0, "") and got[7] == (14, "0:14") and got[6] == (12, "0:12")
    assert got[5] == (9, "0:9")  # its original is document 4
    lines = line_dedup.materialize(line_dedup.line_table(docs.filter("doc_id in (1, 2, 3, 6, 7)")), "lines")
    first = line_dedup.materialize(line_dedup._ranked(lines, "h", "g").select("d", "t", "i", "r"), "ranks")
    runs = {(r["d"], r["i"], r["f"]["d"], r["f"]["i"], r["lines"]) for r in line_dedup.repeated_runs(first, 3).collect()}
    assert {(2, 1, 1, 3, 7), (7, 0, 1, 0, 14), (6, 0, 1, 6, 7), (3, 4, 3, 0, 4), (6, 7, 3, 0, 5)} <= runs
    assert len(line_dedup.suffix_ranks(first)) == 4  # 14 lines: depths 1, 2, 4, 8


# --------------------------------------------------------------- packing


def whole_tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(packing.tokenizer_path())


def check_packing(rows, texts):
    tok = whole_tokenizer()
    by = collections.defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
    for i, t in texts.items():
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        own = sorted(by[i], key=lambda r: r["piece"])
        assert [(r["start"], r["length"]) for r in own] == [(s, min(4096, len(ids) - s)) for s in range(0, len(ids), 4096)], i
        assert all(r["ids_crc32"] == zlib.crc32(ids[r["start"] : r["start"] + r["length"]].tobytes()) for r in own), i
    seqs = collections.defaultdict(list)
    for r in rows:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for own in seqs.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 4096
    return len(seqs), sum(r["length"] for r in rows)


def test_packing(spark, docs, odd, empty):
    n, total = check_packing(queries.op10_packing(spark, SF).collect(), docs)
    assert n <= -(-total // 4096) + 2
    rows = packing.pack_documents(odd).collect()
    check_packing(rows, {i: t for i, t in ODD if i != 8})
    assert sum(r["doc_id"] == 8 for r in rows) == 2
    assert packing.pack_documents(empty).count() == 0


def test_segments_of_long_texts():
    rng = np.random.default_rng(3)
    text = b" ".join(bytes(rng.integers(97, 123, int(n)).astype(np.uint8)) for n in rng.integers(1, 40, 500)) + b"\n" + b"x" * 900 + b"\ty"
    parts = list(packing.segments(text, 100))
    assert b"".join(parts) == text and [w for p in parts for w in p.split()] == text.split() and len(parts) > 50


def test_packing_splits_a_common_length(spark, monkeypatch):
    monkeypatch.setattr(packing, "CELL_ROWS", 7)
    monkeypatch.setattr(packing, "GROUP_BYTES", 50)
    docs = {k: f"word{k % 3} and some more text of one length, longer than a block" for k in range(300)}
    rows = packing.pack_documents(spark.createDataFrame(list(docs.items()), "doc_id long, text string")).collect()
    check_packing(rows, docs)


def test_plan_uses_every_piece_once():
    rng = np.random.default_rng(2)
    for capacity in (10, 100, 4096):
        for _ in range(5):
            hist = {int(x): int(n) for x, n in zip(rng.integers(1, capacity + 1, 60), rng.integers(1, 40, 60), strict=True)}
            rows, bins = packing.plan_bins(hist, capacity)
            served, load = collections.Counter(), collections.Counter()
            for length, first, copies, offset, first_bin, n in rows:
                assert first == served[length]
                served[length] += copies * n
                for b in range(first_bin, first_bin + n):
                    load[b] += copies * length
            assert served == collections.Counter(hist) and len(load) == bins and max(load.values()) <= capacity
            assert bins <= 1.25 * -(-sum(k * v for k, v in hist.items()) // capacity) + 1


# --------------------------------------------------------------- classifier


def test_classifier_held_out(spark):
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet("/root/testdata/sf0.1/labels.parquet").collect()}
    rows = queries.op7_quality_cnn(spark, "/root/testdata/sf0.1").collect()
    assert len(rows) == 10_000
    own = [r for r in rows if r["held_out"] and r["doc_id"] in labels]
    for r in rows[:500]:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)
    pos = sorted(r["score"] for r in own if labels[r["doc_id"]] == 1)
    neg = sorted(r["score"] for r in own if labels[r["doc_id"]] == 0)
    auc = np.mean([np.searchsorted(neg, p) / len(neg) for p in pos])
    right = np.mean([r["predicted"] == labels[r["doc_id"]] for r in own])
    print("auc", auc, "accuracy", right, len(pos), len(neg))
    assert auc > 0.95 and right > 0.95


def test_classifier_odd(spark, odd, empty):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    rows = quality_cnn.classify(odd, labels).collect()
    assert len(rows) == len(ODD) and all(r["score"] == 0.5 for r in rows)
    assert quality_cnn.classify(empty, labels).count() == 0


def test_training_draws_from_whole_texts():
    cfg = quality_cnn.Config()
    texts = [bytes(range(33, 127)) * 300, b"", b"short"]
    counts = quality_cnn.chunk_counts(np.array([len(t) for t in texts]), cfg)
    seen = set()
    rng = np.random.default_rng(0)
    for _ in range(200):
        chunks, of = quality_cnn.epoch(texts, counts, rng, cfg)
        assert chunks.shape == (len(of), cfg.chunk) and collections.Counter(of.tolist()) == {0: cfg.epoch_chunks, 1: 1, 2: 1}
        seen |= {bytes(c) for c, k in zip(chunks, of, strict=True) if k == 0}
    assert texts[0][-20:] in b"".join(seen) and len(seen) > 40


def test_classifier_covers_whole_text():
    cfg = quality_cnn.Config()
    model = quality_cnn.new_model(cfg)
    rng = np.random.default_rng(0)
    model["out"] = rng.normal(0, 1, model["out"].shape).astype(np.float32)
    a = rng.integers(97, 123, 5000).astype(np.uint8)
    b = a.copy()
    b[-600:] = rng.integers(33, 60, 600)
    data = np.concatenate([a, b, a])
    got = quality_cnn.score_texts(data, np.array([0, 5000, 10000, 15000]), model, cfg)
    assert abs(got[0] - got[2]) < 1e-9 and abs(got[0] - got[1]) > 1e-6
