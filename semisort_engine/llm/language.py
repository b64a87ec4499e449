"""Language identification: averaged embeddings of hashed subwords under a linear softmax, with calibrated rejection.

A text is lower-cased; everything but letters becomes one blank. Its subwords are the byte runs of ``GRAMS`` lengths,
hashed to ``BUCKETS`` rows of an embedding. Their mean goes through a linear layer and a softmax. Both layers are
trained by stochastic gradient descent in numpy on a bounded sample of labelled rows, taken by a hash of id and text: at
most ``PER_LANGUAGE`` for each language, ``IN_ALL`` together (20 at least for each of the most frequent languages), and
``TRAIN_CHARS`` characters of each. A part of the sample is held back: it sets the softmax temperature (least log loss).

The score under which a text is rejected is calibrated on both sides. How texts in a language that wasn't learned score is
seen by fitting ``FOLDS`` more models, each without some of the languages, and scoring those languages' texts: ``REFUSED``
of them should be rejected. But ``ACCEPTED`` of the held-back texts that are classed rightly must pass, which takes
precedence. Fewer than three languages leave no such model (a lone language always scores 1); the second rule alone holds.

Prediction multiplies the two layers once, so a subword costs one look-up of a row with a number for each language;
whole texts are scored, in pieces of bounded memory.

Nulls: a text that is null or has no letter gets ``und``, score 0, and is rejected. Rows with a null lang don't train.
With no labelled row every text gets ``und``. Rows with equal ids are separate rows. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

BUCKETS_LOG2, DIM, GRAMS = 16, 16, (2, 3, 4)
#: Documents of each language, and of all together, that training may read, and characters of each.
PER_LANGUAGE, IN_ALL, TRAIN_CHARS = 600, 12_000, 50_000
EPOCHS, RATE, BATCH = 6, 0.5, 32
#: Subwords of one document that a training step looks at, drawn anew each epoch.
STEP_GRAMS = 400
ACCEPTED, REFUSED, FOLDS = 0.999, 0.9, 4
#: The models without some languages see every so many-th row of the sample.
FOLD_SHARE = 3
UND = "und"
_NOT_LETTERS = regex.compile(r"[^\p{L}\p{M}]+")
_LETTER = regex.compile(r"\p{L}")
#: Bytes of text scored in one numpy step.
PIECE = 1 << 18


def held_out(id_col: str = "doc_id") -> Column:
    """Rows that never train: crc32 of the id as text leaves 2 when divided by 4."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def plain(text: str) -> bytes:
    return (" " + _NOT_LETTERS.sub(" ", text.lower()).strip() + " ").encode("utf-8", "replace")


def subwords(data: bytes) -> list[np.ndarray]:
    """Bucket of every byte run, by length."""
    b = np.frombuffer(data, np.uint8).astype(np.uint32)
    out = []
    for n in GRAMS:
        if len(b) < n:
            continue
        code = np.full(len(b) - n + 1, n, np.uint32)
        for i in range(n):
            code = code * np.uint32(257) + b[i : len(b) - n + 1 + i]
        out.append((code * np.uint32(2654435761)) >> np.uint32(32 - BUCKETS_LOG2))
    return out


@dataclass
class Model:
    """``weights[bucket]``: what one subword adds to each language's logit before the mean is taken."""

    languages: list[str]
    weights: np.ndarray
    bias: np.ndarray
    temperature: float = 1.0
    reject_below: float = 0.0

    def logits(self, text: str) -> np.ndarray:
        data, total, n = plain(text), np.zeros(len(self.languages)), 0
        lap = max(GRAMS) - 1
        for at in range(0, max(1, len(data) - lap), PIECE):
            piece = data[at : at + PIECE + lap]
            for size, grams in zip(GRAMS, subwords(piece)):
                if at + PIECE + lap < len(data):
                    grams = grams[:PIECE]
                # a histogram first: repeated subwords cost one look-up
                if len(grams) > 4096:
                    counts = np.bincount(grams, minlength=1 << BUCKETS_LOG2)
                    total += counts @ self.weights
                else:
                    total += self.weights[grams].sum(axis=0)
                n += len(grams)
        return total / max(n, 1) + self.bias

    def predict(self, text: str | None) -> tuple[str, float, bool]:
        """Language, calibrated probability, and whether it is too low to be trusted."""
        if not text or not self.languages or not _LETTER.search(text):
            return UND, 0.0, True
        p = softmax(self.logits(text) / self.temperature)
        best = int(p.argmax())
        return self.languages[best], float(p[best]), bool(p[best] < self.reject_below)


def softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def fit(rows: list[tuple[str, str]], seed: int = 0) -> Model:
    """``rows``: (text, language), in any fixed order."""
    rows = [(t, l) for t, l in rows if t and _LETTER.search(t)]
    model, right = fit_layers(rows, seed)
    if len(right):
        bounds = [np.quantile(right, 1 - ACCEPTED)]
        strange = scores_of_unlearned(rows, model.languages, seed)
        if strange:
            bounds.append(np.quantile(strange, REFUSED))
        model.reject_below = float(min(bounds))
    return model


def scores_of_unlearned(rows: list[tuple[str, str]], languages: list[str], seed: int) -> list[float]:
    """Scores of texts of some languages under a model of the others, for each fold of languages."""
    found: list[float] = []
    rows = rows[::FOLD_SHARE]
    for fold in range(min(FOLDS, len(languages))):
        gone = set(languages[fold::FOLDS])
        if len(languages) - len(gone) < 2:
            continue
        model, _ = fit_layers([(t, l) for t, l in rows if l not in gone], seed)
        found += [model.predict(t)[1] for t, l in rows if l in gone]
    return found


def fit_layers(rows: list[tuple[str, str]], seed: int) -> tuple[Model, np.ndarray]:
    """A model that rejects nothing yet, and the scores of the held-back texts that it classes rightly."""
    languages = sorted({l for _, l in rows})
    if not languages:
        return Model([], np.zeros((1 << BUCKETS_LOG2, 0), np.float32), np.zeros(0)), np.zeros(0)
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(rows))
    n_back = len(rows) // 5 if len(rows) >= 20 else 0
    back, train = [rows[i] for i in order[:n_back]], [rows[i] for i in order[n_back:]]
    grams = [np.concatenate(subwords(plain(t))).astype(np.uint16) for t, _ in train]
    label = np.array([languages.index(l) for _, l in train])
    emb = rng.uniform(-1 / DIM, 1 / DIM, (1 << BUCKETS_LOG2, DIM)).astype(np.float32)
    out = np.zeros((len(languages), DIM), np.float32)
    bias = np.zeros(len(languages), np.float32)
    steps, done = EPOCHS * -(-len(train) // BATCH), 0
    for _ in range(EPOCHS):
        mixed = rng.permutation(len(train))
        for at in range(0, len(mixed), BATCH):
            batch = mixed[at : at + BATCH]
            rate = RATE * (1 - done / steps)
            done += 1
            picks = [g if len(g) <= STEP_GRAMS else g[rng.integers(0, len(g), STEP_GRAMS)] for g in (grams[i] for i in batch)]
            sizes = np.array([len(g) for g in picks])
            flat = np.concatenate(picks)
            starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
            mean = np.add.reduceat(emb[flat], starts, axis=0) / sizes[:, None]
            p = softmax(mean @ out.T + bias)
            p[np.arange(len(batch)), label[batch]] -= 1
            back_to = p @ out
            out -= rate * p.T @ mean
            bias -= rate * p.mean(axis=0)
            # a document's gradient goes to each of its subwords; a subword of many documents takes their mean
            by_bucket = np.argsort(flat, kind="stable")
            sorted_flat = flat[by_bucket]
            first = np.flatnonzero(np.diff(sorted_flat.astype(np.int64), prepend=-1))
            move = np.add.reduceat(np.repeat(back_to, sizes, axis=0).astype(np.float32)[by_bucket], first, axis=0)
            emb[sorted_flat[first]] -= rate * move / np.diff(first, append=len(flat))[:, None].astype(np.float32)
    model = Model(languages, (emb @ out.T).astype(np.float32), bias.astype(np.float64))
    if back:
        logits = np.array([model.logits(t) for t, _ in back])
        truth = np.array([languages.index(l) for _, l in back])

        def loss(t: float) -> float:
            # smoothed labels: separable rows would ask for certainty without bound
            p = np.log(np.maximum(softmax(logits / t), 1e-12))
            return float(-(0.98 * p[np.arange(len(truth)), truth] + 0.02 * p.mean(axis=1)).mean())

        model.temperature = float(min(np.geomspace(0.05, 5, 60), key=loss))
        p = softmax(logits / model.temperature)
        return model, p.max(axis=1)[p.argmax(axis=1) == truth]
    return model, np.zeros(0)


def train(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_language: int = PER_LANGUAGE) -> Model:
    """Fits on at most ``per_language`` rows of each language, taken by a hash of id and text from all rows that may
    train; rows that are equal in both count once."""
    may = df.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & ~held_out(id_col))
    counts = {r.lang: r.n for r in may.groupBy(F.col(lang_col).alias("lang")).agg(F.count("*").alias("n")).collect()}
    if not counts:
        return fit([])
    largest = sorted(counts, key=lambda x: (-counts[x], x))[: IN_ALL // 20]
    per_language = min(per_language, max(20, IN_ALL // len(largest)))
    turn = F.xxhash64(F.col(id_col), F.col(text_col))
    place = F.pmod(turn, F.lit(1 << 30)) / (1 << 30)
    wanted = F.lit(False)
    for lang in largest:
        # A little more than is wanted; the first by the hash are taken.
        wanted = wanted | ((F.col(lang_col) == lang) & (place < 1.2 * per_language / counts[lang]))
    rows = may.filter(wanted).select(F.col(id_col).alias("i"), F.substring(F.col(text_col), 1, TRAIN_CHARS).alias("t"), F.col(lang_col).alias("l"), turn.alias("h"))
    rows = rows.groupBy("l", "h").agg(F.min("i").alias("i"), F.min("t").alias("t"))
    rank = F.row_number().over(W.partitionBy("l").orderBy("h"))
    taken = rows.withColumn("r", rank).filter(F.col("r") <= per_language).select("i", "t", "l").collect()
    return fit([(r.t, r.l) for r in sorted(taken, key=lambda r: (r.i is None, r.i, r.t))])


def identify(df: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, lang_pred, score, rejected`` of every whole text."""
    shared = df.sparkSession.sparkContext.broadcast(model)  # a fixed size: buckets times languages

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            found = [m.predict(t.as_py()) for t in b.column(1)]
            lang, score, rejected = ([x[i] for x in found] for i in range(3))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(rejected, pa.bool_())], ["doc_id", "lang_pred", "score", "rejected"])

    rows = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id bigint, lang_pred string, score double, rejected boolean")


def predictions(df: DataFrame) -> DataFrame:
    found = identify(df, train(df))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "rejected")


def accepted(df: DataFrame) -> DataFrame:
    """``df`` without the documents whose language is rejected, by one pass over the texts."""
    model = df.sparkSession.sparkContext.broadcast(train(df))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = [not model.value.predict(t.as_py())[2] for t in b.column(b.schema.get_field_index("text"))]
            yield b.filter(pa.array(keep, pa.bool_()))

    return df.mapInArrow(run, df.schema)
