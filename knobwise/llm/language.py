"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Text is folded to lower-case letters and blanks; the n-grams of one to three
characters go to a fixed number of hashed buckets. Term frequencies are shares of a
text's n-grams, document frequencies are counted over all training documents. The
weights are learnt with follow-the-regularised-leader and an elastic net, which
leaves most of them at zero, on a bounded sample of the training documents (a
parameter), and the probabilities are calibrated by a temperature fitted on a part
of that sample that was kept back.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_of_id, lean, slices, table

BUCKETS = 1 << 16
ORDERS = (1, 2, 3)
#: Term frequencies are scaled to about this sum, so that learning rates suit them.
SCALE = 32.0
#: Bytes of text handled at a time, and characters of one part of a long text; a part's arrays take some hundred bytes a character.
SLICE_BYTES, WINDOW = 1 << 20, 1 << 17
UNDETERMINED = "und"

_FOLD: dict[str, np.ndarray] = {}


def fold_table() -> np.ndarray:
    """Code point to lower-case letter, or to a blank for what is no letter; made once per worker."""
    if "t" not in _FOLD:
        out = np.full(0x110000, 32, np.uint32)
        for c in range(0x110000):
            char = chr(c)
            if char.isalpha():
                low = char.lower()
                out[c] = ord(low) if len(low) == 1 else c
        _FOLD["t"] = out
    return _FOLD["t"]


def windows(text: str) -> list[str]:
    """A text, at least one blank long, in parts of bounded length, each after the two characters before it (two blanks at the start).

    Every n-gram ends in exactly one part, so counts and sums add up to those of the whole text.
    """
    led = f"  {text or ' '}"
    return [led[i : i + 2 + WINDOW] for i in range(0, len(led) - 2, WINDOW)]


def gram_codes(parts: list[str]) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """For parts of texts: folded characters in a row, bucket of the n-gram ending at each (one array per order), and where each part starts.

    The first two characters of a part only lead into it.
    """
    points = np.frombuffer("".join(parts).encode("utf-32-le", "surrogatepass"), np.uint32)
    chars = fold_table()[points]
    lens = np.array([len(t) for t in parts])
    ends = np.cumsum(lens)
    a = chars * np.uint32(0x9E3779B1)
    b = np.zeros_like(a)
    b[1:] = (a[:-1] ^ (a[:-1] >> np.uint32(15))) * np.uint32(0x85EBCA77)
    c = np.zeros_like(a)
    c[1:] = (b[:-1] ^ (b[:-1] >> np.uint32(13))) * np.uint32(0xC2B2AE3D)
    one, two = a ^ np.uint32(0x68E31DA4), a + b
    three = two + c
    shift = np.uint32(32 - (BUCKETS.bit_length() - 1))
    mix = np.uint32(0x2C1B3C6D)
    return chars, [((g ^ (g >> np.uint32(16))) * mix) >> shift for g in (one, two, three)], ends - lens


@dataclass
class LanguageModel:
    """Languages, weights with the document frequencies folded in, biases, temperature."""

    langs: list[str]
    weights: np.ndarray
    bias: np.ndarray
    temperature: float

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language and probability of each whole text; ``und`` and 0 without letters or without a learnt language."""
        texts = [t or "" for t in texts]
        if not texts:
            return [], np.zeros(0)
        parts = [(i, p) for i, t in enumerate(texts) for p in windows(t)]
        sums, letters, grams = np.zeros((len(texts), len(self.langs))), np.zeros(len(texts), np.int64), np.zeros(len(texts), np.int64)
        for some in _bounded(parts):
            owner = np.array([i for i, _ in some])
            chars, codes, starts = gram_codes([p for _, p in some])
            total = np.take(self.weights, codes[0], axis=0)
            for c in codes[1:]:
                total += np.take(self.weights, c, axis=0)
            known = chars != 32
            for lead in (starts, starts + 1):
                total[lead], known[lead] = 0, False
            np.add.at(sums, owner, np.add.reduceat(total, starts, axis=0, dtype=np.float64))
            np.add.at(letters, owner, np.add.reduceat(known, starts, dtype=np.int64))
            np.add.at(grams, owner, np.diff(np.append(starts, len(chars))) - 2)
        if not self.langs:
            return [UNDETERMINED] * len(texts), np.zeros(len(texts))
        logits = (self.bias + SCALE * sums / (grams * len(ORDERS))[:, None]) / self.temperature
        logits -= logits.max(axis=1, keepdims=True)
        p = np.exp(logits)
        p /= p.sum(axis=1, keepdims=True)
        best = p.argmax(axis=1)
        seen = letters > 0
        return [self.langs[b] if s else UNDETERMINED for b, s in zip(best, seen, strict=True)], np.where(seen, p[np.arange(len(best)), best], 0.0)


def _bounded(parts: list[tuple[int, str]]) -> Iterator[list[tuple[int, str]]]:
    """Runs of parts of about WINDOW characters each."""
    run, size = [], 0
    for i, p in parts:
        if size and size + len(p) > WINDOW:
            yield run
            run, size = [], 0
        run.append((i, p))
        size += len(p)
    if run:
        yield run


def sparse_features(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of one text with their term frequencies times SCALE."""
    counts = np.zeros(BUCKETS, np.int64)
    for part in windows(text):
        for c in gram_codes([part])[1]:
            counts += np.bincount(c[2:], minlength=BUCKETS)
    ids = np.flatnonzero(counts)
    return ids.astype(np.int32), (counts[ids] * (SCALE / counts.sum())).astype(np.float32)


def train_ftrl(rows: list[tuple[np.ndarray, np.ndarray, int]], classes: int, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.02, l2: float = 0.02, epochs: int = 2) -> tuple[np.ndarray, np.ndarray]:
    """Weights and biases by follow-the-regularised-leader, one update per row and class."""
    z, n = np.zeros((BUCKETS + 1, classes)), np.zeros((BUCKETS + 1, classes))

    def weights(zi: np.ndarray, ni: np.ndarray) -> np.ndarray:
        return np.where(np.abs(zi) > l1, -(zi - np.sign(zi) * l1) / ((beta + np.sqrt(ni)) / alpha + l2), 0.0)

    for _ in range(epochs):
        for ids, x, y in rows:
            at, xs = np.append(ids, BUCKETS), np.append(x, 1.0)
            w = weights(z[at], n[at])
            s = xs @ w
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y] -= 1
            g = xs[:, None] * p
            sigma = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / alpha
            z[at] += g - sigma * w
            n[at] += g * g
    w = weights(z, n)
    return w[:BUCKETS], w[BUCKETS]


def fit_temperature(logits: np.ndarray, y: np.ndarray) -> float:
    """The temperature of least log loss, by golden section on its logarithm.

    The targets are smoothed by one document in n + 2, as for a rule of succession,
    so that classes which separate perfectly still get a finite temperature.
    """
    if not len(y) or logits.shape[1] < 2:
        return 1.0
    blur = 1 / (len(y) + 2)

    def loss(log_t: float) -> float:
        s = logits / np.exp(log_t)
        s = s - s.max(axis=1, keepdims=True)
        nll = np.log(np.exp(s).sum(axis=1, keepdims=True)) - s
        own = nll[np.arange(len(y)), y]
        return float(((1 - blur) * own + blur * (nll.sum(axis=1) - own) / (s.shape[1] - 1)).mean())

    low, high, golden = np.log(0.05), np.log(20.0), (np.sqrt(5) - 1) / 2
    for _ in range(40):
        a, b = high - golden * (high - low), low + golden * (high - low)
        low, high = (low, b) if loss(a) <= loss(b) else (a, high)
    return float(np.exp((low + high) / 2))


def document_frequencies(df: DataFrame, text_col: str = "text") -> DataFrame:
    """(bucket, n): in how many texts of df each bucket occurs; counted per task, then summed."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, seen = np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, bool)
        for whole in batches:
            for batch in slices(whole, "text", SLICE_BYTES):
                parts = [(i, p) for i, t in enumerate(batch.column("text").to_pylist()) for p in windows(t or "")]
                last = -1
                for some in _bounded(parts):
                    _, codes, starts = gram_codes([p for _, p in some])
                    ends = np.append(starts[1:], len(codes[0])).tolist()
                    for (i, _), b, e in zip(some, (starts + 2).tolist(), ends, strict=True):
                        if i != last:
                            counts += seen
                            seen[:] = False
                            last = i
                        for c in codes:
                            seen[c[b:e]] = True
                counts += seen
                seen[:] = False
            whole = batch = None  # before the next one is read
        used = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array(counts[used])], ["bucket", "n"])

    return df.select(F.col(text_col).alias("text")).mapInArrow(lean(work), "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n"))


def train_language_model(train: DataFrame, max_docs: int = 6000, lang_col: str = "lang", text_col: str = "text", id_col: str = "doc_id", seed: int = 0) -> LanguageModel:
    """Fit on a table of documents with non-null languages.

    Document frequencies cover all its rows. The weights see about ``max_docs``
    documents, as many of each language as it has or its equal share, chosen by a
    hash of the id. What reaches the driver is bounded by the number of buckets, of
    languages and by max_docs times the buckets of a document. Without training
    rows the model has no languages and predicts ``und``.
    """
    train = train.where(F.col(lang_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    sizes = {r["lang"]: r["n"] for r in train.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    langs = sorted(sizes)
    if not langs:
        return LanguageModel([], np.zeros((BUCKETS, 0), np.float32), np.zeros(0), 1.0)
    idf = np.zeros(BUCKETS, np.float32)
    total = sum(sizes.values())
    for r in document_frequencies(train).collect():
        idf[r["bucket"]] = np.log((1 + total) / (1 + r["n"])) + 1
    quota = max(1, max_docs // len(langs))
    share = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(min(1.0, quota / sizes[k])))])
    draw = F.pmod(F.xxhash64(F.col("id").cast("string"), F.lit(seed)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    chosen = train.where(draw < share[F.col("lang")])

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, xs = [], []
            for t in batch.column("text").to_pylist():
                i, x = sparse_features(t or "")
                ids.append(i.tobytes())
                xs.append(x.tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("id").cast(pa.string()), batch.column("lang"), pa.array(ids, pa.binary()), pa.array(xs, pa.binary())], ["id", "lang", "ids", "xs"])

    got = chosen.select(F.col("id").cast("string").alias("id"), "lang", "text").mapInArrow(lean(features), "id string, lang string, ids binary, xs binary").toArrow().to_pylist()
    got.sort(key=lambda r: (xxhash.xxh64_intdigest(str(r["id"]), seed), r["lang"], r["ids"]))
    rows = []
    for r in got:
        ids = np.frombuffer(r["ids"], np.int32)
        rows.append((ids, np.frombuffer(r["xs"], np.float32) * idf[ids], langs.index(r["lang"])))
    kept_back, learnt = rows[::5] if len(rows) >= 50 else [], [r for i, r in enumerate(rows) if i % 5 or len(rows) < 50]
    w, bias = train_ftrl(learnt, len(langs))
    held = [(x @ w[ids] + bias, y) for ids, x, y in kept_back]
    temperature = fit_temperature(np.array([s for s, _ in held]), np.array([y for _, y in held]))
    return LanguageModel(langs, (w * idf[:, None]).astype(np.float32), bias, temperature)


def _named(df: DataFrame, model: LanguageModel, text_col: str, keep: list[str]) -> tuple[DataFrame, list[str]]:
    """The columns in keep under names of their own, with __lang and __score; no shuffle."""
    held = df.sparkSession.sparkContext.broadcast((model.langs, model.weights, model.bias, model.temperature))
    own = [f"__k{i}" for i in range(len(keep))]
    text = own[keep.index(text_col)] if text_col in keep else "__text"  # a text goes to the worker once

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = LanguageModel(*held.value)
        for whole in batches:
            for batch in slices(whole, text, SLICE_BYTES):
                langs, scores = m.predict(batch.column(text).to_pylist())
                yield pa.RecordBatch.from_arrays([*[batch.column(n) for n in own], pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*own, "__lang", "__score"])
            whole = batch = None  # before the next one is read

    kinds = "".join(f"{n} {df.schema[c].dataType.simpleString()}, " for n, c in zip(own, keep, strict=True))
    sent = dict(zip(own, keep, strict=True)) | {text: text_col}
    picked = df.select(*[F.col(f"`{c}`").alias(n) for n, c in sent.items()])
    return picked.mapInArrow(lean(work), f"{kinds}__lang string, __score double"), own


def identify(df: DataFrame, model: LanguageModel, keep: tuple[str, ...] = ("doc_id",), text_col: str = "text") -> DataFrame:
    """The columns in keep, lang_pred and score for every row of df; no shuffle.

    The whole text counts, whatever its length. Null, empty and letterless texts get
    ``und`` with score 0. Equal texts get equal results, repeated rows stay.
    """
    out, own = _named(df, model, text_col, list(keep))
    return out.select(*[F.col(n).alias(c) for n, c in zip(own, keep, strict=True)], F.col("__lang").alias("lang_pred"), F.col("__score").alias("score"))


def keep_identified(df: DataFrame, model: LanguageModel, least_score: float, text_col: str = "text") -> DataFrame:
    """Rows of df, with all their columns, whose language is determined with at least least_score."""
    out, own = _named(df, model, text_col, df.columns)
    kept = out.where((F.col("__lang") != UNDETERMINED) & (F.col("__score") >= least_score))
    return kept.select(*[F.col(n).alias(c) for n, c in zip(own, df.columns, strict=True)])


def held_out() -> Column:
    return crc_of_id() % 3 == 1


def train_on_documents(docs: DataFrame) -> LanguageModel:
    """Learn from text and lang of the rows outside the hold-out fold only."""
    return train_language_model(docs.where(~held_out()))


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language and probability of every document, learnt outside the hold-out fold; und and 0 for null and letterless texts."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    out = identify(docs, train_on_documents(docs))
    return out.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
