"""Quality rules: counts over whole texts, and a linear-chain conditional random field over lines.

The field labels every line with words as content or boilerplate; Viterbi decoding finds the best labelling of a document, and the share of words in
content lines decides whether it stays. It is trained here on a bounded sample of labelled documents (a line of a document of quality 1 is content, of
quality 0 boilerplate)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import map_arrow
from . import common

#: Fixed values of the contract.
SYMBOLS = "#*$%&|<>"
WHITE = " \t\n\v\f\r"
MIN_WORDS, MAX_REPEAT_SHARE = 50, 50
#: Bounds of the training sample: documents of each quality (about), and lines of each.
TRAIN_DOCS, TRAIN_LINES = 2000, 64
#: Least share of words in content lines of a document that stays.
CONTENT_SHARE = 0.5
N_FEATURES = 11
_SYM, _UPPER, _DIGIT, _LOUD = SYMBOLS.encode(), bytes(range(65, 91)), bytes(range(48, 58)), b"!?"


def repeated_words(words: list[bytes]) -> int:
    """Words inside three-word windows that occur twice or more in the text, the first occurrence included."""
    n = len(words)
    if n < 4:
        return 0
    number: dict[bytes, int] = {}
    ids = np.array([number.setdefault(w, len(number)) for w in words], dtype=np.int64)
    m = len(number)
    if m == n:
        return 0
    pair = ids[:-1] * m + ids[1:]
    if m >= 1 << 21:  # three ids would not fit in 63 bits
        pair = np.unique(pair, return_inverse=True)[1]
    code = pair[:-1] * m + ids[2:]
    order = np.sort(code)
    twice = order[1:][order[1:] == order[:-1]]
    if not len(twice):
        return 0
    at = np.flatnonzero(np.isin(code, twice))
    inside = np.zeros(n, dtype=bool)
    inside[at] = inside[at + 1] = inside[at + 2] = True
    return int(inside.sum())


def lines_of(data: bytes) -> tuple[list[tuple], list[int], int]:
    """Features and word counts of the lines with words, and how many of these equal an earlier line."""
    feats, sizes, seen, again = [], [], set(), 0
    for line in data.split(b"\n"):
        words = line.split()
        if not words:
            continue
        dup = line in seen
        again += dup
        seen.add(line)
        n, k = len(line), len(words)
        sym = n - len(line.translate(None, _SYM))
        upper = n - len(line.translate(None, _UPPER))
        digit = n - len(line.translate(None, _DIGIT))
        loud = n - len(line.translate(None, _LOUD))
        feats.append((1.0, min(1.0, 8 * sym / n), min(1.0, 2 * upper / n), min(1.0, 8 * digit / n), min(1.0, 8 * loud / n), 1.0 - len(set(words)) / k, float(dup), float(k < 5), min(1.0, k / 40), float(line.rstrip()[-1:] in (b".", b"!", b"?")), min(1.0, n / k / 20)))
        sizes.append(k)
    return feats, sizes, again


class LineField:
    """weights: N_FEATURES x 2 (boilerplate, content), and a 2 x 2 transition score. Without training every line is content."""

    def __init__(self, weights: np.ndarray | None = None, moves: np.ndarray | None = None):
        self.weights = np.zeros((N_FEATURES, 2)) if weights is None else weights
        self.moves = np.zeros((2, 2)) if moves is None else moves
        self.trained = weights is not None

    def viterbi(self, scores: np.ndarray) -> list[bool]:
        """Content or not, for the lines whose label scores are given; a tie is content."""
        (bb, bc), (cb, cc) = self.moves.tolist()
        rows = scores.tolist()
        b, c = rows[0]
        back = []
        for eb, ec in rows[1:]:
            from_b, from_c = c + cb <= b + bb and c + cb < b + bb, c + cc >= b + bc
            back.append((from_b, from_c))
            b, c = eb + (b + bb if from_b else c + cb), ec + (c + cc if from_c else b + bc)
        label = c >= b
        out = [label]
        for from_b, from_c in reversed(back):
            label = from_c if label else not from_b
            out.append(label)
        return out[::-1]

    @classmethod
    def fit(cls, sequences: list[tuple[np.ndarray, int]], steps: int = 120, rate: float = 0.3, ridge: float = 1e-3) -> LineField:
        """Maximise the conditional likelihood of labels that are constant over each document, by forward-backward and Adam, over all sequences at once."""
        labels = {y for _, y in sequences}
        if labels != {0, 1}:
            return cls()
        longest = max(len(x) for x, _ in sequences)
        n = len(sequences)
        x = np.zeros((n, longest, N_FEATURES))
        there = np.zeros((n, longest), dtype=bool)
        for i, (rows, _) in enumerate(sequences):
            x[i, : len(rows)] = rows
            there[i, : len(rows)] = True
        y = np.array([y for _, y in sequences])
        # Each document weighs the same, and each label as much as the other.
        share = np.where(y == 1, 0.5 / max(1, (y == 1).sum()), 0.5 / max(1, (y == 0).sum()))
        lines = there.sum(1)
        theta = np.zeros(N_FEATURES * 2 + 4)
        m, v = np.zeros_like(theta), np.zeros_like(theta)
        gold_x = np.zeros((N_FEATURES, 2))
        gold_moves = np.zeros((2, 2))
        for label in (0, 1):
            own = y == label
            gold_x[:, label] = ((x[own] * there[own][..., None]).sum(1) * (share[own] / lines[own])[:, None]).sum(0)
            gold_moves[label, label] = (share[own] * (lines[own] - 1) / lines[own]).sum()
        weight = share / lines
        for step in range(1, steps + 1):
            w, t = theta[: N_FEATURES * 2].reshape(N_FEATURES, 2), theta[N_FEATURES * 2 :].reshape(2, 2)
            e = x @ w
            forward, backward = np.zeros((n, longest, 2)), np.zeros((n, longest, 2))
            forward[:, 0] = e[:, 0]
            for i in range(1, longest):
                now = np.logaddexp(forward[:, i - 1, 0, None] + t[0], forward[:, i - 1, 1, None] + t[1]) + e[:, i]
                forward[:, i] = np.where(there[:, i, None], now, forward[:, i - 1])
            for i in range(longest - 2, -1, -1):
                after = e[:, i + 1] + backward[:, i + 1]
                now = np.logaddexp(t[:, 0] + after[:, 0, None], t[:, 1] + after[:, 1, None])
                backward[:, i] = np.where(there[:, i + 1, None], now, 0)
            total = np.logaddexp(forward[:, -1, 0], forward[:, -1, 1])
            unary = np.exp(forward + backward - total[:, None, None]) * (there * weight[:, None])[..., None]
            got_moves = np.zeros((2, 2))
            if longest > 1:
                pair = forward[:, :-1, :, None] + t + (e[:, 1:] + backward[:, 1:])[:, :, None, :] - total[:, None, None, None]
                got_moves = (np.exp(np.minimum(pair, 50)) * (there[:, 1:] * weight[:, None])[..., None, None]).sum((0, 1))
            slope = np.concatenate([(gold_x - np.einsum("ntf,ntl->fl", x, unary)).ravel(), (gold_moves - got_moves).ravel()]) - ridge * theta
            m, v = 0.9 * m + 0.1 * slope, 0.999 * v + 0.001 * slope**2
            theta = theta + rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-9)
        return cls(theta[: N_FEATURES * 2].reshape(N_FEATURES, 2), theta[N_FEATURES * 2 :].reshape(2, 2))


def train(docs: DataFrame, labels: DataFrame, train_docs: int = TRAIN_DOCS, train_lines: int = TRAIN_LINES) -> LineField:
    """Fit on about train_docs labelled documents of each quality (by hash of their ids) and train_lines lines of each at most.

    Labels without an id or quality count for nothing; of repeated labels for an id the least counts. Without both kinds the field is untrained."""
    known = labels.where("doc_id is not null and quality in (0, 1)").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    sizes = {r.quality: r.n for r in known.groupBy("quality").agg(F.count(F.lit(1)).alias("n")).collect()}
    share = F.when(F.col("quality") == 1, min(1.0, train_docs / sizes.get(1, 1))).otherwise(min(1.0, train_docs / sizes.get(0, 1)))
    chosen = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < share * (1 << 30)).limit(4 * train_docs)
    # About twice train_docs rows of two numbers, and never over four times: the broadcast is bounded.
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").where("text is not null").select("doc_id", "quality", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.chunks(batches):
            feats = [np.array(lines_of(t.encode("utf-8", "replace"))[0][:train_lines], dtype=np.float32).tobytes() for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(batch.column(1).to_pylist(), pa.int32()), pa.array(feats, pa.binary())], ["doc_id", "quality", "feats"])

    got = sorted((r.doc_id, r.quality, bytes(r.feats)) for r in map_arrow(rows, run, "doc_id long, quality int, feats binary").where("length(feats) > 0").collect())
    return LineField.fit([(np.frombuffer(f, dtype=np.float32).reshape(-1, N_FEATURES).astype(float), q) for _, q, f in got])


OUT = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, content_share double, n_lines long, n_content_lines long"


def label(docs: DataFrame, field: LineField, content_share: float = CONTENT_SHARE) -> DataFrame:
    """Counts and verdict of every document. A null or empty text has no words and fails; repeated ids each have their row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.chunks(batches):
            rows, feats, sizes = [], [], []
            for text in batch.column(1).to_pylist():
                text = text or ""
                data = text.encode("utf-8", "replace")
                words = data.split()
                f, s, again = lines_of(data)
                repeat = repeated_words(words)
                n = len(words)
                rows.append((n, len(text) - sum(map(text.count, WHITE)), sum(map(text.count, SYMBOLS)), again, repeat, n < MIN_WORDS or 100 * repeat > MAX_REPEAT_SHARE * n))
                feats += f
                sizes.append(s)
            scores = (np.array(feats) if feats else np.zeros((0, N_FEATURES))) @ field.weights
            at, more = 0, []
            for row, s in zip(rows, sizes, strict=True):
                marks = field.viterbi(scores[at : at + len(s)]) if s else []
                at += len(s)
                share = sum(k for k, mark in zip(s, marks, strict=True) if mark) / row[0] if row[0] else 0.0
                more.append((not row[5] and share >= content_share, share, len(s), sum(marks)))
            cols = list(zip(*[a + b for a, b in zip(rows, more, strict=True)], strict=True))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in cols[:5]), pa.array(cols[5], pa.bool_()), pa.array(cols[6], pa.bool_()), pa.array(cols[7], pa.float64()), pa.array(cols[8], pa.int64()), pa.array(cols[9], pa.int64())], [x.split()[0] for x in OUT.split(", ")])

    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), run, OUT)


def keep(docs: DataFrame, field: LineField, content_share: float = CONTENT_SHARE) -> DataFrame:
    """The rows of docs, with all their columns, that the rules keep: verdict and row travel together, so nothing is joined."""
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.chunks(batches):
            marks = []
            for text in batch.column(names.index("text")).to_pylist():
                data = (text or "").encode("utf-8", "replace")
                words = data.split()
                n = len(words)
                if n < MIN_WORDS or 100 * repeated_words(words) > MAX_REPEAT_SHARE * n:
                    marks.append(False)
                    continue
                f, s, _ = lines_of(data)
                marks.append(sum(k for k, mark in zip(s, field.viterbi(np.array(f) @ field.weights), strict=True) if mark) >= content_share * n)
            yield batch.filter(pa.array(marks, pa.bool_()))

    return map_arrow(docs, run, docs.schema)


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """label() over the whole of documents, by a field trained on the labelled ones; null, empty and repeated rows as there."""
    docs = common.read(spark, sf_dir, "documents")
    return label(docs, train(docs, common.read(spark, sf_dir, "labels")))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows of docs that keep() keeps, by a field trained on the labelled ones among them; a null or empty text goes, repeated rows share their verdict."""
    return keep(docs, train(docs, common.read(spark, sf_dir, "labels")))
