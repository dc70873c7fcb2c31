"""Byte-level convolutional quality classifier, in numpy.

Bytes are embedded, filters slide over them, and the responses are max-pooled
over overlapping chunks that cover the whole document; a small dense layer turns
a chunk's pooled responses into a logit, and the mean over a document's chunks,
squashed, is its probability.

The network learns on the driver from at most ``Config.train_docs`` labelled
rows of each class, whole texts.  An epoch visits every text in
``Config.epoch_chunks`` of its chunks, drawn from all of them, so that long texts
weigh no more than others.  Scoring reads all texts whole.

Defined cases: a null or empty text is scored as padding alone; rows that repeat
get equal scores; a null id is kept as a row (not held out); without labels of
both classes every score is 0.5; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridbfs.llm.common import doc_text
from gridbfs.llm.hashing import text_bytes


@dataclass(frozen=True)
class Config:
    dims: int = 4  # of a byte's embedding
    width: int = 8  # bytes under a filter
    stride: int = 2
    filters: int = 32
    hidden: int = 16
    block: int = 64  # bytes pooled at once
    chunk_blocks: int = 8
    hop_blocks: int = 6  # chunks overlap by chunk_blocks - hop_blocks
    train_docs: int = 1500
    epoch_chunks: int = 6
    epochs: int = 14
    seed: int = 3
    score_bytes: int = 1 << 18

    @property
    def chunk(self) -> int:
        return self.block * self.chunk_blocks


Model = dict[str, np.ndarray]


def new_model(cfg: Config) -> Model:
    rng = np.random.default_rng(cfg.seed)
    k = cfg.width * cfg.dims
    return {
        "emb": rng.normal(0, 0.5, (256, cfg.dims)).astype(np.float32),
        "conv": rng.normal(0, (2 / k) ** 0.5, (k, cfg.filters)).astype(np.float32),
        "conv_b": np.zeros(cfg.filters, np.float32),
        "dense": rng.normal(0, (2 / cfg.filters) ** 0.5, (cfg.filters, cfg.hidden)).astype(np.float32),
        "dense_b": np.zeros(cfg.hidden, np.float32),
        "out": np.zeros((cfg.hidden, 1), np.float32),
        "out_b": np.zeros(1, np.float32),
    }


def _windows(b: np.ndarray, cfg: Config) -> np.ndarray:
    return np.lib.stride_tricks.sliding_window_view(b, cfg.width, axis=-1)[..., :: cfg.stride, :]


def chunk_counts(sizes: np.ndarray, cfg: Config) -> np.ndarray:
    """Overlapping chunks of texts of so many bytes."""
    blocks = (sizes + cfg.width + cfg.block - 1) // cfg.block
    return np.maximum(1, -(-(blocks - cfg.chunk_blocks) // cfg.hop_blocks) + 1)


def epoch(texts: list[bytes], counts: np.ndarray, rng: np.random.Generator, cfg: Config) -> tuple[np.ndarray, np.ndarray]:
    """(chunks, text of each): up to ``epoch_chunks`` of every text's chunks, drawn without repeats."""
    own, chunks = [], []
    for k, (text, n) in enumerate(zip(texts, counts.tolist(), strict=True)):
        for nth in range(n) if n <= cfg.epoch_chunks else rng.choice(n, cfg.epoch_chunks, replace=False):
            at = int(nth) * cfg.hop_blocks * cfg.block
            chunks.append(text[at : at + cfg.chunk].ljust(cfg.chunk, b"\0"))
            own.append(k)
    return np.frombuffer(b"".join(chunks), np.uint8).reshape(-1, cfg.chunk), np.array(own, np.int64)


def train(texts: list[bytes], classes: np.ndarray, cfg: Config) -> Model:
    """Adam on chunks of texts with their text's class."""
    model = new_model(cfg)
    if len(set(classes.tolist())) < 2:
        return model
    rng = np.random.default_rng(cfg.seed)
    counts = chunk_counts(np.array([len(t) for t in texts], np.int64), cfg)
    seen = np.minimum(counts, cfg.epoch_chunks)
    share = (seen * classes).sum() / seen.sum()
    first = {k: np.zeros_like(v) for k, v in model.items()}
    second = {k: np.zeros_like(v) for k, v in model.items()}
    step = 0
    for _ in range(cfg.epochs):
        chunks, of = epoch(texts, counts, rng, cfg)
        labels = classes[of]
        weight = np.where(labels == 1, 0.5 / max(share, 1e-9), 0.5 / max(1 - share, 1e-9)).astype(np.float32)
        order = rng.permutation(len(chunks))
        for s in range(0, len(order), 64):
            own = order[s : s + 64]
            win = _windows(chunks[own], cfg)  # (n, places, width)
            x = model["emb"][win].reshape(*win.shape[:2], -1)
            a = x @ model["conv"]
            best = a.argmax(1)  # (n, filters)
            rows = np.arange(len(own))[:, None]
            top = np.take_along_axis(a, best[:, None, :], 1)[:, 0] + model["conv_b"]
            pooled = np.maximum(top, 0)
            z = pooled @ model["dense"] + model["dense_b"]
            hid = np.maximum(z, 0)
            logit = (hid @ model["out"] + model["out_b"])[:, 0]
            p = 1 / (1 + np.exp(-np.clip(logit, -30, 30)))
            g = ((p - labels[own]) * weight[own] / len(own)).astype(np.float32)[:, None]
            grad = {"out": hid.T @ g, "out_b": g.sum(0)}
            gz = (g @ model["out"].T) * (z > 0)
            grad["dense"], grad["dense_b"] = pooled.T @ gz, gz.sum(0)
            gt = (gz @ model["dense"].T) * (top > 0)
            grad["conv_b"] = gt.sum(0)
            picked = x[rows, best]  # (n, filters, width * dims)
            grad["conv"] = np.einsum("nfk,nf->kf", picked, gt)
            gx = (gt[:, :, None] * model["conv"].T[None]).reshape(-1, cfg.dims)
            emb = np.zeros_like(model["emb"])
            np.add.at(emb, win[rows, best].reshape(-1), gx)
            grad["emb"] = emb
            step += 1
            rate = 0.004 * min(1, step / 30) * np.sqrt(1 - 0.999**step) / (1 - 0.9**step)
            for k in model:
                first[k] = 0.9 * first[k] + 0.1 * grad[k]
                second[k] = 0.999 * second[k] + 0.001 * grad[k] ** 2
                model[k] = (model[k] - rate * first[k] / (np.sqrt(second[k]) + 1e-8)).astype(np.float32)
    return model


def score_texts(data: np.ndarray, offsets: np.ndarray, model: Model, cfg: Config) -> np.ndarray:
    """Probability of each document data[offsets[i]:offsets[i+1]]."""
    sizes = np.diff(offsets)
    blocks = (sizes + cfg.width + cfg.block - 1) // cfg.block
    ends = np.cumsum(blocks)
    pooled = np.empty((int(ends[-1]) if len(ends) else 0, cfg.filters), np.float32)
    padded = np.zeros(len(pooled) * cfg.block + cfg.width, np.uint8)
    for i, size in enumerate(sizes):
        to = int(ends[i] - blocks[i]) * cfg.block
        padded[to : to + size] = data[offsets[i] : offsets[i + 1]]
    step = max(1, cfg.score_bytes // cfg.block)
    for s in range(0, len(pooled), step):
        n = min(step, len(pooled) - s)
        own = padded[s * cfg.block : (s + n) * cfg.block + cfg.width - cfg.stride]
        x = np.ascontiguousarray(model["emb"][own]).reshape(-1)
        view = np.lib.stride_tricks.as_strided(
            x, (n * cfg.block // cfg.stride, cfg.width * cfg.dims), (x.itemsize * cfg.dims * cfg.stride, x.itemsize), writeable=False
        )
        pooled[s : s + n] = (view @ model["conv"]).reshape(n, -1, cfg.filters).max(1)
    pooled = np.maximum(pooled + model["conv_b"], 0)
    chunks = chunk_counts(sizes, cfg)
    doc = np.repeat(np.arange(len(sizes)), chunks)
    nth = np.arange(len(doc)) - np.repeat(np.cumsum(chunks) - chunks, chunks)
    first = (ends - blocks)[doc] + nth * cfg.hop_blocks
    last = np.minimum(first + cfg.chunk_blocks, ends[doc])
    top = pooled[first]
    for k in range(1, cfg.chunk_blocks):
        top = np.maximum(top, pooled[np.minimum(first + k, last - 1)])
    hid = np.maximum(top @ model["dense"] + model["dense_b"], 0)
    logit = (hid @ model["out"] + model["out_b"])[:, 0].astype(np.float64)
    mean = np.bincount(doc, logit, len(sizes)) / chunks
    return 1 / (1 + np.exp(-np.clip(mean, -30, 30)))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(False))


def training_texts(docs: DataFrame, labels: DataFrame, cfg: Config) -> tuple[list[bytes], np.ndarray]:
    """Bounded sample: the first rows of each class by hash, each a whole text."""
    usable = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").alias("y")).filter(
        F.col("doc_id").isNotNull() & F.col("y").isNotNull() & ~held_out(F.col("doc_id"))
    )
    ids = None
    for y in (0, 1):
        own = usable.filter(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(cfg.train_docs)
        ids = own if ids is None else ids.unionByName(own)
    # the sample of ids has at most 2 * train_docs rows
    joined = doc_text(docs).join(F.broadcast(ids), "doc_id").select(F.encode("text", "UTF-8").alias("text"), F.col("y").cast("int").alias("y"))
    rows = sorted((bytes(r["text"]), r["y"]) for r in joined.toLocalIterator())
    return [t for t, _ in rows], np.array([y for _, y in rows])


def classify(docs: DataFrame, labels: DataFrame, cfg: Config | None = None, threshold: float = 0.3) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row."""
    cfg = cfg or Config()
    model = train(*training_texts(docs, labels, cfg), cfg)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column(1))
            scores = score_texts(data, offsets, model, cfg) if len(offsets) > 1 else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    scored = doc_text(docs).mapInArrow(run, "doc_id long, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
