"""Language ID as mixture inference: which languages, and in which proportions, make a document's n-grams likely.

Each language is a distribution over hashed letter trigrams. Expectation-maximisation finds a document's proportions; nested sets of its strongest
languages compete by penalised likelihood, and the strongest language of the winning set is the prediction, with its proportion as score."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import map_arrow
from . import common

BUCKETS = 1 << 15
#: Expected bound of the training sample: documents of each language, drawn by hash of their id.
TRAIN_DOCS = 2500
#: Of the penalised likelihood: cost of one more language, times the log of the number of n-grams; most languages in a set; steps of the maximisation.
PENALTY, STEPS, REFINE = 3.0, 10, 4
UNKNOWN = "und"
#: Least share of the strongest language of a document that the pipeline keeps.
LEAST_SHARE = 0.5
_CELLS = 4_000_000
_LETTER = np.full(256, 32, dtype=np.uint32)
_LETTER[97:123] = np.arange(97, 123)
_LETTER[128:] = np.arange(128, 256)


def grams(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of the letter trigrams of a whole text, and how often each occurs. Case is folded; runs of other characters are one blank."""
    codes = _LETTER[np.frombuffer(f" {text.lower()} ".encode("utf-8", "replace"), dtype=np.uint8)]
    blank = codes == 32
    codes = codes[~(blank & np.concatenate([[False], blank[:-1]]))]
    if len(codes) < 3:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    h = (codes[:-2] * np.uint32(65599) + codes[1:-1]) * np.uint32(65599) + codes[2:]
    h = (h * np.uint32(2654435761)) >> np.uint32(17)
    counts = np.bincount(h, minlength=BUCKETS)
    at = np.flatnonzero(counts)
    return at, counts[at]


def has_letters(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


class Mixture:
    def __init__(self, langs: list[str], counts: np.ndarray):
        """counts: languages x BUCKETS."""
        self.langs = langs
        smooth = counts + 0.5
        self.logp = np.log(smooth / smooth.sum(1, keepdims=True)).astype(np.float32).T.copy() if langs else np.zeros((BUCKETS, 0), dtype=np.float32)

    def _em(self, p, c, doc, starts, n, pi, steps):
        for _ in range(steps):
            w = p * pi[doc]
            w *= (c / np.maximum(w.sum(1), 1e-30))[:, None]
            pi = np.add.reduceat(w, starts, axis=0) / n[:, None]
        return pi

    def _fit(self, p, shift, c, doc, starts, pi):
        return np.add.reduceat(c * (np.log(np.maximum((p * pi[doc]).sum(1), 1e-30)) + shift), starts)

    def infer(self, profiles: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        """Proportions of every language (rows: documents, each with a gram at least).

        Sets of the k strongest languages are tried for every k, until no document's likelihood could outweigh the penalty of one more language: a mixture is
        at most as likely as every gram's best language."""
        starts = np.cumsum([0, *(len(a) for a, _ in profiles[:-1])])
        at, c = np.concatenate([a for a, _ in profiles]), np.concatenate([b for _, b in profiles]).astype(np.float32)
        doc = np.repeat(np.arange(len(profiles)), [len(a) for a, _ in profiles])
        n = np.add.reduceat(c, starts)
        logp = self.logp[at]
        shift = logp.max(1)
        p = np.exp(logp - shift[:, None])
        size = len(self.langs)
        pi = self._em(p, c, doc, starts, n, np.full((len(profiles), size), 1 / size, dtype=np.float32), STEPS)
        rank = np.argsort(np.argsort(-pi, axis=1, kind="stable"), axis=1, kind="stable")
        cost = PENALTY * np.log(np.maximum(n, 2.0))
        best = np.zeros_like(pi)
        best_value = np.full(len(profiles), -np.inf)
        bound = np.add.reduceat(c * shift, starts)
        for k in range(1, size + 1):
            if not (bound - k * cost > best_value).any():
                break
            now = np.where(rank < k, np.maximum(pi, 1e-6), 0).astype(np.float32)
            now /= now.sum(1, keepdims=True)
            if k > 1:
                now = self._em(p, c, doc, starts, n, now, REFINE)
            value = self._fit(p, shift, c, doc, starts, now) - k * cost
            better = value > best_value
            best[better], best_value[better] = now[better], value[better]
        return best

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float], list[list[float]]]:
        names, scores, shares = [UNKNOWN] * len(texts), [0.0] * len(texts), [[] for _ in texts]
        if not self.langs:
            return names, scores, shares
        group: list[tuple[int, tuple]] = []
        cells = 0

        def settle() -> None:
            if group:
                got = self.infer([x for _, x in group])
                top = got.argmax(1)
                for (i, _), t, row in zip(group, top.tolist(), got.tolist(), strict=True):
                    names[i], scores[i], shares[i] = self.langs[t], min(1.0, max(0.0, row[t])), row
                group.clear()

        for i, text in enumerate(texts):
            if has_letters(text):
                found = grams(text)
                if not len(found[0]):  # letters that fold to nothing countable: the languages are equally likely
                    found = (np.zeros(1, dtype=np.int64), np.ones(1, dtype=np.int64))
                group.append((i, found))
                cells += len(found[0]) * len(self.langs)
                if cells > _CELLS:
                    settle()
                    cells = 0
        settle()
        return names, scores, shares


def held_out() -> F.Column:
    """crc32 of the id as text, mod 5, is 0; a null id counts as the empty text, and so is held out."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 5 == 0


def train(docs: DataFrame, train_docs: int = TRAIN_DOCS) -> Mixture:
    """Learn each language from about train_docs of its documents at most; held-out documents, null languages and null texts teach nothing."""
    rows = docs.select("doc_id", "lang", "text").where("lang is not null and text is not null").where(~held_out())
    sizes = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    langs = sorted(x for x in sizes if x != UNKNOWN)
    if not langs:
        return Mixture([], np.zeros((0, BUCKETS)))
    share = F.create_map(*[F.lit(x) for lang in langs for x in (lang, min(1.0, train_docs / sizes[lang]))])
    chosen = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < 1e6 * F.element_at(share, F.col("lang")))
    number = {lang: i for i, lang in enumerate(langs)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((len(langs), BUCKETS), dtype=np.int64)
        for batch in common.chunks(batches):
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if lang in number:
                    at, n = grams(text)
                    counts[number[lang], at] += n
        lang, at = np.nonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(lang, pa.int32()), pa.array(at, pa.int32()), pa.array(counts[lang, at], pa.int64())], ["lang", "at", "n"])

    # The sample is bounded, so few partitions count it, and their counts are languages x buckets at most.
    counted = map_arrow(chosen.select("lang", "text").repartition(16), run, "lang int, at int, n long").groupBy("lang", "at").agg(F.sum("n").alias("n"))
    counts = np.zeros((len(langs), BUCKETS))
    for r in counted.groupBy("lang").agg(F.collect_list("at").alias("at"), F.collect_list("n").alias("n")).collect():
        counts[r.lang, r["at"]] = r["n"]
    return Mixture(langs, counts)


def predict(docs: DataFrame, model: Mixture) -> DataFrame:
    """doc_id, held_out, lang_pred, score, proportions (map of the languages that the document is made of). A text that is null or has no letters is
    `und` with score 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.chunks(batches):
            names, scores, shares = model.predict(batch.column(2).to_pylist())
            mixed = [[(lang, x) for lang, x in zip(model.langs, row, strict=False) if x > 0] for row in shares]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(names), pa.array(scores, pa.float64()), pa.array(mixed, pa.map_(pa.string(), pa.float64()))], ["doc_id", "held_out", "lang_pred", "score", "proportions"])

    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), "text"), run, "doc_id long, held_out boolean, lang_pred string, score double, proportions map<string,double>")


def keep(docs: DataFrame, model: Mixture, least: float = LEAST_SHARE) -> DataFrame:
    """The rows of docs, with all their columns, whose language is found: not `und`, and the strongest language has at least the least share."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.chunks(batches):
            names, scores, _ = model.predict(batch.column(at).to_pylist())
            yield batch.filter(pa.array([n != UNKNOWN and s >= least for n, s in zip(names, scores, strict=True)], pa.bool_()))

    return map_arrow(docs, run, docs.schema)


def op3_language_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's language, learnt from the documents that are not held out. Null texts and texts without letters are `und` with score 0; long texts
    are counted whole; of equally strong languages the first by name leads; rows that repeat an id have a row each; an empty table gives no rows."""
    docs = common.read(spark, sf_dir, "documents")
    return predict(docs, train(docs))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows of docs whose language is found, all columns as they are (whatever their names); repeated rows stay repeated."""
    return keep(docs, train(docs))
