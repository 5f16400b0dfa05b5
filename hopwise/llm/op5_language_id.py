"""Language identification by interpolated Kneser-Ney character models.

Each language has a character model of order five over words: a word's characters and
its end are predicted from up to four characters before them, back to the word's
start. So a text's log-likelihood is the sum over its words, and words are scored once
per task and kept in a bounded table. A model is sorted hash arrays, two per order: of
the language's n-grams with their log-probabilities, and of its contexts with the
log-weights of backing off. The language of the lowest cross-entropy per character wins.

Models are fitted each in a task of its own on a bounded sample of a language's labelled
texts, chosen by a hash of the text: about `docs_per_lang` texts and `chars_per_lang`
characters, none longer than `longest`; of every language that has a label. A model has
at most ORDER arrays of as many entries as its sample has characters, 12 bytes each; in
effect a tenth of that. The driver and each task hold the models of all languages.
Rejection is calibrated on a fifth of the sample that the models are not fitted on: a
text goes if its best cross-entropy lies above the third quartile of its language by
`spread` interquartile ranges (0.25 nats each at least), or if it has no letter.

Null, empty or letterless text gets `und`, score 0 and is rejected; null labels are not
learned from; without any labelled text every text is `und`. Repeated rows, ties (the
first language in order of name wins) and extra columns need no care.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytescan import LOWER, mix, owners, prefix_sums, span_hash, words
from .common import mapped, stored

ORDER = 5
EDGE = 0x20
#: Characters that an unseen one is one of.
ALPHABET = 4096
UNKNOWN = "und"
NOT_LETTER = np.ones(256, bool)
NOT_LETTER[[*range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = False
_step = np.random.default_rng(77).integers(1, 1 << 63, ORDER, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: Scores that a task's table of words holds, over all languages, before it is emptied.
TABLE_SCORES = 800_000
#: One text in so many of the sample is for calibration only.
CALIBRATION = 5


def code_points(words_: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Edge, characters and edge of each word, one after the other; place in the word; the word."""
    points = np.frombuffer("".join(f" {w} " for w in words_).encode("utf-32-le"), np.uint32).astype(np.uint64)
    sizes = np.fromiter((len(w) + 2 for w in words_), np.int64, len(words_))
    place = np.arange(len(points)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    return points, place, owners(sizes)


def gram_hashes(points: np.ndarray) -> list[np.ndarray]:
    """For each order k (from 0) the hash of the k characters that end at each place."""
    out, total = [np.zeros(len(points), np.uint64)], np.zeros(len(points), np.uint64)
    for k in range(1, ORDER + 1):
        total = total.copy()
        if k <= len(points):
            total[k - 1 :] += (points[: len(points) - k + 1] + np.uint64(1)) * _step[k - 1]
        out.append(mix(total + np.uint64(k * 0xA0761D6478BD642F & 0xFFFFFFFFFFFFFFFF)))
    return out


def find(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row of each key in a sorted table, and whether it is there."""
    if not len(table):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    at = np.minimum(np.searchsorted(table, keys), len(table) - 1)
    return at, table[at] == keys


@dataclass
class CharacterModel:
    """One language's arrays, by order - 1."""

    grams: list[np.ndarray]  # sorted hashes
    log_p: list[np.ndarray]
    contexts: list[np.ndarray]  # sorted hashes
    log_back: list[np.ndarray]

    def places(self, hashes: list[np.ndarray], place: np.ndarray) -> np.ndarray:
        """Log-probability of the character at each place of some words, 0 at a word's first edge."""
        total = np.zeros(len(place), np.float32)
        open_ = place > 0
        for k in range(ORDER, 0, -1):
            at = np.flatnonzero(open_ & (place >= k - 1))
            row, hit = find(self.grams[k - 1], hashes[k][at])
            total[at[hit]] += self.log_p[k - 1][row[hit]]
            open_[at[hit]] = False
            rest = at[~hit]
            row, known = find(self.contexts[k - 1], hashes[k - 1][rest - 1] if k > 1 else np.zeros(len(rest), np.uint64))
            total[rest[known]] += self.log_back[k - 1][row[known]]
        total[open_] -= np.float32(np.log(ALPHABET))
        return total


def word_scores(models: list[CharacterModel], words_: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Log-likelihood by each model and number of predicted characters of each word."""
    points, place, word = code_points(words_)
    hashes = gram_hashes(points)
    sums = np.stack([np.bincount(word, m.places(hashes, place), len(words_)) for m in models], 1)
    return sums, np.bincount(word[place > 0], minlength=len(words_))


def kneser_ney(words_: list[str], weight: np.ndarray) -> CharacterModel:
    """The model of a language's words and their counts."""
    points, place, word = code_points(words_)
    hashes, w = gram_hashes(points), weight[word]
    out = CharacterModel([], [], [], [])
    for k in range(1, ORDER + 1):
        at = np.flatnonzero((place > 0) & (place >= k - 1))
        raw = at if k == ORDER else at[place[at] == k - 1]
        keys, n = [hashes[k][raw]], [w[raw]]
        if k < ORDER:  # elsewhere what counts is how many characters stand before the n-gram
            longer = at[place[at] >= k]
            _, first = np.unique(hashes[k + 1][longer], return_index=True)
            keys.append(hashes[k][longer[first]])
            n.append(np.ones(len(first)))
        grams, back = np.unique(np.concatenate(keys), return_inverse=True)
        counts = np.bincount(back, np.concatenate(n), len(grams))
        _, where = np.unique(hashes[k][at], return_index=True)
        here = at[where]  # grams in the same order, each at one of its places
        context = hashes[k - 1][here - 1] if k > 1 else np.zeros(len(here), np.uint64)
        names, of = np.unique(context, return_inverse=True)
        totals, followers = np.bincount(of, counts, len(names)), np.bincount(of, minlength=len(names))
        ones, twos = np.count_nonzero(counts == 1), np.count_nonzero(counts == 2)
        discount = min(max(ones / (ones + 2 * twos), 0.1), 0.95) if ones else 0.5
        # The n-gram without its first character is one of the order below.
        lower = 1.0 / ALPHABET if k == 1 else np.exp(out.log_p[k - 2][find(out.grams[k - 2], hashes[k - 1][here])[0]])
        weights = discount * followers / totals
        p = np.maximum(counts - discount, 0) / totals[of] + weights[of] * lower
        out.grams.append(grams)
        out.log_p.append(np.log(np.maximum(p, 1e-12)).astype(np.float32))
        out.contexts.append(names)
        out.log_back.append(np.log(np.maximum(weights, 1e-12)).astype(np.float32))
    return out


@dataclass
class Fitted:
    models: dict[str, CharacterModel]  # by language, in order of name
    most: dict[str, float]  # the cross-entropy beyond which a text is rejected


def sampled(labelled: DataFrame, docs_per_lang: int, chars_per_lang: int, longest: int) -> DataFrame:
    """lang, text and `calibrates` of a sample of each language's rows."""
    rows = labelled.where("lang is not null and text is not null").where(F.length("text") <= longest).select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))
    sizes = rows.groupBy("lang").agg(F.count("*").alias("docs"), F.sum(F.length("text")).alias("chars")).collect()
    if not sizes:
        return rows.select("lang", "text", F.lit(False).alias("calibrates")).limit(0)
    rate = F.create_map(*(x for r in sizes for x in (F.lit(r["lang"]), F.lit(min(1.0, docs_per_lang / r["docs"], chars_per_lang / max(1, r["chars"]))))))
    chosen = rows.where(F.pmod(F.xxhash64("text"), F.lit(1_000_003)) < rate[F.col("lang")] * 1_000_003)
    # Copies of one text have one hash: without this they would all be in the sample.
    return chosen.dropDuplicates(["lang", "text"]).withColumn("calibrates", F.pmod(F.xxhash64("text", F.lit("calibration")), F.lit(CALIBRATION)) == 0)


def _model_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """lang and the pickled model of rows <lang, word, count>, sorted; one language is held."""

    def made() -> pa.RecordBatch:
        t = pa.Table.from_batches(held)
        model = kneser_ney(t.column("word").to_pylist(), t.column("count").to_numpy().astype(float))
        return pa.RecordBatch.from_arrays([pa.array([lang], pa.string()), pa.array([pickle.dumps(model, protocol=5)], pa.binary())], ["lang", "model"])

    held, lang = [], None
    for batch in batches:
        names = batch.column(0).to_pylist()
        cuts = [0, *(i for i in range(1, len(names)) if names[i] != names[i - 1]), len(names)]
        for a, b in zip(cuts, cuts[1:]):
            if a == b:
                continue
            if held and names[a] != lang:
                yield made()
                held = []
            held.append(batch.slice(a, b - a))
            lang = names[a]
    if held:
        yield made()


def fit(labelled: DataFrame, docs_per_lang: int = 1500, chars_per_lang: int = 8_000_000, longest: int = 65_536, spread: int = 6) -> Fitted:
    """Fit on the bounded sample, each language in a task."""
    sample = stored(sampled(labelled, docs_per_lang, chars_per_lang, longest), "lang-sample")
    # A language all of whose texts would only calibrate is fitted on them.
    thin = sample.groupBy("lang").agg(F.bool_and("calibrates").alias("thin"))
    tokens = sample.join(thin, "lang").where("thin or not calibrates").select("lang", F.explode(F.split(F.lower("text"), r"[\x00-\x40\x5B-\x60\x7B-\x7F]+")).alias("word"))
    counts = tokens.where("word <> ''").groupBy("lang", "word").count()
    made = counts.repartition("lang").sortWithinPartitions("lang", "word").mapInArrow(_model_task, "lang string, model binary").collect()
    fitted = Fitted({r["lang"]: pickle.loads(r["model"]) for r in sorted(made, key=lambda r: r["lang"])}, {})
    if not made:
        return fitted
    scored = identify(sample.where("calibrates").select(F.lit(0).alias("doc_id"), "text"), fitted).where(F.col("lang_pred") != UNKNOWN)
    for r in scored.groupBy("lang_pred").agg(F.percentile("cross_entropy", F.array(F.lit(0.25), F.lit(0.75))).alias("q")).collect():
        fitted.most[r["lang_pred"]] = r["q"][1] + spread * max(0.25, r["q"][1] - r["q"][0])
    return fitted


class Scorer:
    """Scores texts by all models; its table of words lives as long as its task."""

    def __init__(self, models: list[CharacterModel]):
        self.models, self.row = models, {}
        self.most = TABLE_SCORES // len(models)
        self.clear()

    def clear(self) -> None:
        self.row.clear()
        self.scores = np.zeros((1024, len(self.models)), np.float32)
        self.sizes = np.zeros(1024, np.float32)

    def __call__(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Log-likelihoods (texts x languages) and predicted characters of each text."""
        n, low = len(off) - 1, LOWER[data]
        start, end, count = words(low, off, NOT_LETTER)
        doc = owners(count)
        if len(self.row) > self.most:
            self.clear()
        keys, first, back = np.unique(span_hash(prefix_sums(low), start, end), return_index=True, return_inverse=True)
        rows = np.fromiter(map(self.row.get, keys.tolist(), [-1] * len(keys)), np.int64, len(keys))
        new = np.flatnonzero(rows < 0)
        if len(new):
            raw = low.tobytes()
            fresh = [raw[a:b].decode("utf-8", "replace").lower() for a, b in zip(start[first[new]].tolist(), end[first[new]].tolist())]
            scores, sizes = word_scores(self.models, fresh)
            base = len(self.row)
            need = base + len(new)
            while len(self.scores) < need:
                self.scores = np.concatenate((self.scores, np.zeros_like(self.scores)))
                self.sizes = np.concatenate((self.sizes, np.zeros_like(self.sizes)))
            self.scores[base:need], self.sizes[base:need] = scores, sizes
            rows[new] = np.arange(base, need)
            self.row.update(zip(keys[new].tolist(), range(base, need)))
        of_word = rows[back]
        sums = np.stack([np.bincount(doc, self.scores[of_word, j], n) for j in range(len(self.models))], 1)
        return sums, np.bincount(doc, self.sizes[of_word], n)


def has_letter(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    ascii_ = np.flatnonzero(~NOT_LETTER[data] & (data < 0x80))
    out = np.diff(np.searchsorted(ascii_, off)) > 0
    for i in np.flatnonzero(~out).tolist():
        out[i] = any(c.isalpha() for c in data[off[i] : off[i + 1]].tobytes().decode("utf-8", "replace"))
    return out


PREDICTED = "lang_pred string, score double, cross_entropy double, rejected boolean"


def predictions(docs: DataFrame, fitted: Fitted, carry: list[str], prefix: str = "") -> DataFrame:
    """The `carry` columns of every row and PREDICTED, its names behind `prefix`."""
    shared = docs.sparkSession.sparkContext.broadcast(fitted)

    def start() -> Callable[[np.ndarray, np.ndarray], list[pa.Array]]:
        langs, most = list(shared.value.models), shared.value.most
        scorer = Scorer(list(shared.value.models.values())) if langs else None
        limit = np.array([most.get(x, np.inf) for x in langs])

        def function(data: np.ndarray, off: np.ndarray) -> list[pa.Array]:
            n = len(off) - 1
            if scorer is None:
                pred, score, entropy, rejected = [UNKNOWN] * n, np.zeros(n), np.full(n, np.nan), np.ones(n, bool)
            else:
                sums, sizes = scorer(data, off)
                real = has_letter(data, off) & (sizes > 0)
                cross = -sums / np.maximum(sizes, 1)[:, None]
                best = cross.argmin(1)
                entropy = cross[np.arange(n), best]
                score = np.where(real, 1 / np.exp(-10 * (cross - entropy[:, None])).sum(1), 0)
                rejected = ~real | (entropy > limit[best])
                pred = [langs[b] if r else UNKNOWN for b, r in zip(best.tolist(), real.tolist())]
                entropy = np.where(real, entropy, np.nan)
            return [pa.array(pred, pa.string()), pa.array(score), pa.array(entropy), pa.array(rejected)]

        return function

    return mapped(docs, carry, start, ", ".join(prefix + c for c in PREDICTED.split(", ")))


def identify(docs: DataFrame, fitted: Fitted) -> DataFrame:
    """doc_id, lang_pred, score, cross_entropy (nats a character) and rejected of every row."""
    return predictions(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), fitted, ["doc_id"])


def identified(docs: DataFrame, fitted: Fitted) -> DataFrame:
    """The rows of docs that are not rejected, as they are."""
    own = "hopwise_"
    return predictions(docs, fitted, docs.columns, own).where(~F.col(own + "rejected")).select(*(F.col(f"`{c}`") for c in docs.columns))


def held_out(doc_id: Column) -> Column:
    """Rows that the models never learn from."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(3)) == 1
