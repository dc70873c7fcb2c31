"""Best-two-fit packing of token pieces into sequences.

Documents are tokenised once; longer ones are cut into full pieces and a rest.
Packing needs only how many pieces have each length, a histogram of at most
``capacity`` rows whatever the input, so the bins are planned for the whole
corpus at once on the driver: a bin is filled greedily with the longest piece
that fits, then its smallest piece gives way to two unpacked pieces that fill
the gap better, if there are such.  A bin's plan is repeated as long as its
lengths last.  Pieces then find their place by rank: the n-th piece of a length
goes to the n-th place that the plan has for that length.

Ranks come from cells of about ``CELL_ROWS`` pieces of a length, so neither a
common length nor a group of copies lands in one task.  A long text is tokenised
in blocks.

Defined cases: a null or empty text is its end token alone; a null id is packed
like any other; rows that repeat are packed one by one; an empty table gives an
empty result.
"""

from __future__ import annotations

import re
import zlib
from array import array
from bisect import bisect_right
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.llm.common import doc_text
from gridbfs.sources.scratch import materialize

CAPACITY = 4096
END_ID = 1
TOKENIZER = "word_bpe_49k.json"
MEMO_WORDS = 600_000  # about 150 MB a worker; a full memo starts anew
GROUP_BYTES = 1 << 20
CELL_ROWS = 5_000


# ------------------------------------------------------------------ tokens


def tokenizer_path(name: str = TOKENIZER) -> str:
    from gridbfs import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordTokens(dict):
    """Token ids of texts through a memo of blank-separated words (UTF-8) to word numbers.

    The tokenizer separates at white space, so a text's ids are its words' ids
    in turn.  Only ASCII blanks separate here; whatever else the tokenizer takes
    for space it handles inside a word.  A word of plain letters with trailing
    marks is its lowered letters and its marks; anything else goes through the
    whole tokenizer.
    """

    # letters whose lower case and composed form are one fixed character each; marks that never join what follows
    SIMPLE = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([!\"#$%&()*+,./:;=>?@\[\]^`{|}~-]*)")

    def __init__(self, path: str):
        super().__init__()
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        # The printable stand-ins of byte-level vocabularies.
        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
        rest = [b for b in range(256) if b not in plain]
        self.stand_in = {b: chr(b) for b in plain} | {b: chr(256 + n) for n, b in enumerate(rest)}
        self.reset()

    def reset(self) -> None:
        self.clear()
        self.marks: dict[str, array] = {}
        self.flat = array("I")
        self.ends = array("q", [0])

    def _whole(self, word: str) -> list[int]:
        return self.tokenizer.encode(word, add_special_tokens=False).ids

    def _lowered(self, low: str) -> list[int]:
        return [t.id for t in self.tokenizer.model.tokenize(low.encode().decode("latin-1").translate(self.stand_in))]

    def _keep(self, raw: bytes, ids) -> int:
        self.flat.extend(ids)
        n = self[raw] = len(self.ends) - 1
        self.ends.append(len(self.flat))
        return n

    def __missing__(self, raw: bytes) -> int:
        word = raw.decode()
        m = self.SIMPLE.fullmatch(word)
        if not m:
            return self._keep(raw, self._whole(word))
        low, marks = m[1].lower(), m[2]
        bare = low.encode()
        n = self.get(bare)
        if n is None:
            n = self._keep(bare, self._lowered(low))
        if bare == raw:
            return n
        ids = self.flat[self.ends[n] : self.ends[n + 1]]
        if marks:
            if marks not in self.marks:
                self.marks[marks] = array("I", self._whole(marks))
            ids += self.marks[marks]
        return self._keep(raw, ids)

    def encode_all(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(uint32 ids of all texts, offsets of each text)."""
        if len(self) > MEMO_WORDS:
            self.reset()
        number = self.__getitem__
        words: list[int] = []
        before = [0]
        for text in texts:
            words.extend(map(number, text.split()))
            before.append(len(words))
        which = np.array(words, np.int64)
        ends, flat = np.frombuffer(self.ends, np.int64), np.frombuffer(self.flat, np.uint32)
        starts = ends[which]
        count = ends[which + 1] - starts
        upto = np.concatenate([[0], np.cumsum(count)])
        ids = flat[np.repeat(starts - upto[:-1], count) + np.arange(upto[-1])] if len(which) else np.zeros(0, np.uint32)
        return ids, upto[before]


_WORKER: dict[str, WordTokens] = {}
_BLANK = re.compile(rb"[ \t\n\r\x0b\x0c]")


def segments(text: bytes, size: int) -> Iterator[bytes]:
    """Parts of about ``size`` bytes that end at an ASCII blank; a longer word stays whole."""
    at = 0
    while at < len(text):
        end = min(len(text), at + size)
        if end < len(text):
            last = max(text.rfind(c, at, end) for c in (b" ", b"\t", b"\n", b"\r", b"\x0b", b"\x0c"))
            if last < at:
                nxt = _BLANK.search(text, end)
                last = nxt.start() if nxt else len(text) - 1
            end = last + 1
        yield text[at:end]
        at = end


def _pieces(path: str, capacity: int):
    schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int32()), ("ids_crc32", pa.int64())])

    def cut(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if path not in _WORKER:
            _WORKER[path] = WordTokens(path)
        tokens = _WORKER[path]
        for batch in batches:
            rows = []
            names, texts = batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist()
            first = 0
            while first < len(texts):
                last, size = first, 0
                while last < len(texts) and (last == first or size + len(texts[last]) <= GROUP_BYTES):
                    size += len(texts[last])
                    last += 1
                if size > GROUP_BYTES and last - first == 1:
                    ids = np.concatenate([tokens.encode_all([x])[0] for x in segments(texts[first], GROUP_BYTES)])
                    at = [0, len(ids)]
                else:
                    ids, at = tokens.encode_all(texts[first:last])
                for k in range(last - first):
                    own = np.append(ids[at[k] : at[k + 1]], np.uint32(END_ID)).astype("<u4", copy=False)
                    for piece, start in enumerate(range(0, len(own), capacity)):
                        cut_ids = own[start : start + capacity]
                        rows.append((names[first + k], piece, start, len(cut_ids), zlib.crc32(cut_ids)))
                first = last
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)] if rows else [pa.array([], f.type) for f in schema], schema=schema)

    return cut


def token_pieces(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32)."""
    cut = _pieces(path or tokenizer_path(), capacity)
    return doc_text(docs, id_col, text_col).mapInArrow(cut, "doc_id long, piece int, start long, length int, ids_crc32 long")


# ------------------------------------------------------------------ plan


def plan_bins(histogram: dict[int, int], capacity: int = CAPACITY) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Places for all pieces: rows (length, first rank, copies in a bin, offset, first bin, bins) and the number of bins.

    A row serves the ranks first .. first + copies * bins - 1 of its length.
    """
    left = np.zeros(capacity + 1, np.int64)
    for length, n in histogram.items():
        left[length] = n
    used = np.zeros(capacity + 1, np.int64)
    at = np.arange(capacity + 1)
    rows, bins = [], 0
    below = np.maximum.accumulate(np.where(left > 0, at, 0))  # longest length at hand up to x
    while below[capacity]:
        taken: dict[int, int] = {}
        gap = capacity
        while gap:
            length = int(below[gap])
            if length and left[length] == taken.get(length, 0):  # all of this length are in the bin
                length = next((x for x in range(length - 1, 0, -1) if left[x] > taken.get(x, 0)), 0)
            if not length:
                break
            k = min(gap // length, int(left[length]) - taken.get(length, 0))
            taken[length] = taken.get(length, 0) + k
            gap -= k * length
        if gap and len(taken) + max(taken.values()) > 2:
            small = min(taken)
            room = gap + small
            free = left.copy()
            for length, k in taken.items():
                free[length] -= k
            first = np.flatnonzero(free[: room + 1])
            if len(first):
                best = np.maximum.accumulate(np.where(free > 0, at, 0))
                second = best[room - first]
                second = np.where((second == first) & (free[first] < 2), best[np.maximum(second - 1, 0)], second)
                total = np.where(second > 0, first + second, 0)
                k = int(total.argmax())
                if total[k] > small and total[k] <= room:
                    taken[small] -= 1
                    for x in (int(first[k]), int(second[k])):
                        taken[x] = taken.get(x, 0) + 1
        taken = {x: k for x, k in taken.items() if k}
        times = min(int(left[x]) // k for x, k in taken.items())
        offset = 0
        for x, k in sorted(taken.items(), reverse=True):
            rows.append((x, int(used[x]), k, offset, bins, times))
            used[x] += k * times
            left[x] -= k * times
            offset += k * x
        bins += times
        below = np.maximum.accumulate(np.where(left > 0, at, 0))
    return rows, bins


def _placer(rows: list[tuple]):
    by_length: dict[int, tuple[list[int], list[tuple]]] = {}
    for row in sorted(rows):
        firsts, own = by_length.setdefault(row[0], ([], []))
        firsts.append(row[1])
        own.append(row)
    schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int32()), ("ids_crc32", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())])

    def place(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            where = []
            for length, rank in zip(batch.column("length").to_pylist(), batch.column("rank").to_pylist(), strict=True):
                firsts, own = by_length[length]
                _, first, copies, offset, bin_, _ = own[bisect_right(firsts, rank) - 1]
                b, c = divmod(rank - first, copies)
                where.append((bin_ + b, offset + c * length))
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:5], pa.array([x[0] for x in where], pa.int64()), pa.array([x[1] for x in where], pa.int64())], schema=schema
            )

    return place


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` with (sequence_id, offset); pieces must be a written table, with a different number ``row`` in each row."""
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    rows, _ = plan_bins(histogram, capacity)
    # one row for each length, at most ``capacity``
    cells = pieces.sparkSession.createDataFrame([(k, n // CELL_ROWS + 1) for k, n in histogram.items()], "length int, cells long")
    celled = pieces.join(F.broadcast(cells), "length").withColumn("cell", F.pmod(F.xxhash64("row"), F.col("cells"))).drop("cells")
    before = Window.partitionBy("length").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    ahead = celled.groupBy("length", "cell").agg(F.count("*").alias("n")).select("length", "cell", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead"))
    inside = Window.partitionBy("length", "cell").orderBy("row")
    ranked = celled.withColumn("nth", F.row_number().over(inside) - 1).join(ahead, ["length", "cell"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("nth") + F.col("ahead")).alias("rank"))
    return ranked.mapInArrow(
        _placer(rows), "doc_id long, piece int, start long, length int, ids_crc32 long, sequence_id long, offset long"
    )


def pack_documents(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every piece of every document with its sequence and place."""
    pieces = token_pieces(docs, path, capacity, id_col, text_col).withColumn("row", F.monotonically_increasing_id())
    return pack(materialize(pieces, "pieces"), capacity)
