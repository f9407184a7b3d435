"""Quality classifier by co-training: a text view and a metadata view teach each other, calibrated scores combine.

Both views are ridge logistic regressions on dense features. Every sum a fit
needs (feature moments, gradients, curvature) is taken over the whole table on
the executors; the driver sees matrices of a fixed size only, so no sample
bounds the rows that are used.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from progagg.llm import shingles as sh
from progagg.llm.common import give_back, stored

WORD_BUCKETS = 64
SOURCE_BUCKETS = 24
LANG_BUCKETS = 8
ROUNDS = 2  # exchanges of pseudo-labels
STEPS = 5  # Newton steps of a fit
CONFIDENT = 0.1  # a view teaches the other on this share of the open rows at either end of its own scores
PSEUDO_WEIGHT = 0.2  # weight of a pseudo-label beside a label, if the view is certain
SCORE_BINS, SCORE_RANGE = 512, 16.0  # histogram of log-odds from which the ends are read
RIDGE = 10.0  # of the views
LINE_RIDGE = 1.0  # of the calibrating lines
FOLDS = 5  # labelled rows of fold 0 calibrate, the others fit
SUM_PARTS = 64  # partial sums that reach the driver at most

_PUNCT = b".,!?|#$%&*-_/:;()\"'@<>[]{}=+~^`\\"
_CLASS = np.zeros(256, np.int64)
_CLASS[ord("a") : ord("z") + 1] = 1
_CLASS[ord("A") : ord("Z") + 1] = 2
_CLASS[ord("0") : ord("9") + 1] = 3
_CLASS[32] = 4
_CLASS[[9, 10, 11, 12, 13]] = 5
_CLASS[128:] = 6
for _k, _c in enumerate(_PUNCT):
    _CLASS[_c] = 7 + _k
_CLASSES = 7 + len(_PUNCT)
TEXT_WIDTH = 1 + _CLASSES + 6 + WORD_BUCKETS
META_WIDTH = 1 + 2 + LANG_BUCKETS + SOURCE_BUCKETS


def text_features(column) -> np.ndarray:
    """Shares of character classes and hashed words, repetition and lengths of each text (no nulls)."""
    offsets, data = sh.arrow_buffers(column)
    out = np.zeros((len(offsets) - 1, TEXT_WIDTH), np.float32)
    out[:, 0] = 1
    k = 0
    for h, bound in sh.word_blocks(offsets, data):
        bucket = (h >> np.uint64(40)).astype(np.int64) % WORD_BUCKETS
        for a, b in zip(bound[:-1], bound[1:]):
            lo, hi = int(offsets[k]), int(offsets[k + 1])
            row, size, n = out[k], hi - lo, b - a
            k += 1
            if size:
                row[1 : 1 + _CLASSES] = np.bincount(_CLASS[data[lo:hi]], minlength=_CLASSES) / size
            x = row[1 + _CLASSES :]
            x[0] = np.log1p(size)
            if n:
                own = np.sort(h[a:b])
                runs = np.diff(np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1], [True]))))
                x[1] = np.log1p(n)
                x[2] = len(runs) / n
                x[3] = runs.max() / n
                x[4] = np.count_nonzero(h[a + 1 : b] == h[a : b - 1]) / n
                x[5] = size / n
                x[6:] = np.bincount(bucket[a:b], minlength=WORD_BUCKETS) / n
    return out


def _hashed(values: list, buckets: int, seed: int) -> np.ndarray:
    import xxhash

    return np.array([xxhash.xxh64_intdigest(str(v), seed) % buckets for v in values], np.int64)


def meta_features(lang: list, source: list, n_chars: list) -> np.ndarray:
    """Hashed language and source, and the stated length; nulls are values of their own."""
    n = len(lang)
    out = np.zeros((n, META_WIDTH), np.float32)
    out[:, 0] = 1
    out[:, 1] = [0 if v is None else np.log1p(max(v, 0)) for v in n_chars]
    out[:, 2] = [v is None for v in n_chars]
    out[np.arange(n), 3 + _hashed(lang, LANG_BUCKETS, 1)] = 1
    out[np.arange(n), 3 + LANG_BUCKETS + _hashed(source, SOURCE_BUCKETS, 2)] = 1
    return out


def _batch_features(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    text = b.column("text").fill_null("") if b.column("text").null_count else b.column("text")
    return text_features(text), meta_features(*[b.column(c).to_pylist() for c in ("lang", "source", "n_chars")])


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _bin(z: np.ndarray) -> np.ndarray:
    return np.clip((z + SCORE_RANGE) * (SCORE_BINS / (2 * SCORE_RANGE)), 0, SCORE_BINS - 1).astype(np.int64)


@dataclass
class View:
    """Weights on standardised features, and the calibration of their scores (slope, offset)."""

    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    slope: float = 1.0
    offset: float = 0.0

    def raw(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.scale) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        """Calibrated log-odds of good quality."""
        return self.slope * self.raw(x) + self.offset


@dataclass
class QualityModel:
    text: View
    meta: View
    prior: float  # log-odds of good quality among the calibration labels
    usable: bool
    taught: list[tuple[int, int]] = field(default_factory=list)  # pseudo-labels to the metadata and the text view, by round

    def log_odds(self, xt: np.ndarray, xm: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of both views together, given quality independent; of the text view; of the metadata view."""
        t, m = self.text.score(xt), self.meta.score(xm)
        return t + m - self.prior, t, m


def _features(docs: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xt, xm = _batch_features(b)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array([r.tobytes() for r in xt], pa.binary()), pa.array([r.tobytes() for r in xm], pa.binary())], names=["doc_id", "xt", "xm"])

    return docs.select("doc_id", "text", "lang", "source", F.col("n_chars").cast("double")).mapInArrow(run, "doc_id long, xt binary, xm binary")


def _sums(rows: DataFrame, shape: list[tuple[int, ...]], part) -> list[np.ndarray]:
    """Sums of arrays that ``part`` makes of each batch; at most SUM_PARTS partial sums reach the driver."""
    size = sum(int(np.prod(s)) for s in shape)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        total = np.zeros(size)
        for b in batches:
            if b.num_rows:
                total += np.concatenate([np.ravel(a) for a in part(b)])
        yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId() % SUM_PARTS], "total": [total.tobytes()]})

    def add(table):
        total = sum(np.frombuffer(t) for t in table.column("total").to_pylist())
        return pa.table({"part": [table.column("part")[0].as_py()], "total": [total.tobytes()]})

    parts = rows.mapInArrow(run, "part long, total binary").groupBy("part").applyInArrow(add, "part long, total binary").collect()
    total = sum((np.frombuffer(r["total"]) for r in parts), np.zeros(size))
    out, at = [], 0
    for s in shape:
        n = int(np.prod(s))
        out.append(total[at : at + n].reshape(s))
        at += n
    return out


def _matrix(column, width: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.float32).reshape(-1, width).astype(np.float64)


def _newton(x: np.ndarray, y: np.ndarray, w: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    p = _sigmoid(x @ weights)
    return x.T @ (w * (y - p)), (x * (w * p * (1 - p) + 1e-9)[:, None]).T @ x


def pseudo_labels(z: np.ndarray, low: float, high: float, base: float) -> tuple[np.ndarray, np.ndarray]:
    """(target, weight) that a view with log-odds ``z`` gives its confident rows, those at most ``low`` or at least ``high``.

    The target is the calibrated probability; the weight is what the view knows
    beyond the rate of good rows, so a view that tells little teaches little.
    """
    p = _sigmoid(z)
    sure = (z <= low) | (z >= high)
    return p, np.where(sure, PSEUDO_WEIGHT * np.abs(p - base) / max(base, 1 - base), 0.0)


def train(docs: DataFrame, labels: DataFrame, rounds: int = ROUNDS, steps: int = STEPS, confident: float = CONFIDENT) -> QualityModel:
    """Fit both views on the labelled rows, exchange pseudo-labels over all rows, calibrate on a fold kept apart.

    In each round a view teaches the other on the open rows that it is most
    sure of, the share ``confident`` at either end of its own calibrated scores.
    Labels that contradict each other for one id count by their majority, ties
    as good. Without labels of both kinds nothing is learned and the model
    keeps everything.
    """
    truth = labels.where("quality is not null").groupBy("doc_id").agg((F.avg("quality") >= 0.5).cast("double").alias("y"))
    fold = F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(FOLDS)).cast("int")
    rows = stored(_features(docs).join(truth, "doc_id", "left").withColumn("fold", fold), "features")
    labelled = rows.where("y is not null")
    fit_rows, held = stored(labelled.where("fold > 0"), "fit"), stored(labelled.where("fold = 0"), "held")
    wt, wm = TEXT_WIDTH, META_WIDTH

    def moments(b: pa.RecordBatch) -> list[np.ndarray]:
        xt, xm = _matrix(b.column("xt"), wt), _matrix(b.column("xm"), wm)
        return [np.array([len(xt)]), xt.sum(0), (xt**2).sum(0), xm.sum(0), (xm**2).sum(0)]

    n, st, qt, sm, qm = _sums(rows, [(1,), (wt,), (wt,), (wm,), (wm,)], moments)
    n = max(n[0], 1)

    def view(s: np.ndarray, q: np.ndarray) -> View:
        mean = s / n
        scale = np.sqrt(np.maximum(q / n - mean**2, 0))
        mean[0], scale[0] = 0, 1  # the constant
        return View(mean, np.where(scale > 1e-6, scale, 1), np.zeros(len(s)))

    model = QualityModel(view(st, qt), view(sm, qm), 0.0, True)
    counts = {r["y"]: r["count"] for r in labelled.groupBy("y").count().collect()}
    if len(counts) < 2:
        model.usable = False
        return model

    def ends(own: QualityModel) -> list[tuple[float, float]]:
        """Log-odds below and above which the share ``confident`` of the open rows lies, of both views."""

        def part(b: pa.RecordBatch) -> list[np.ndarray]:
            free = np.isnan(b.column("y").to_numpy(zero_copy_only=False).astype(float))
            scores = (own.text.score(_matrix(b.column("xt"), wt)), own.meta.score(_matrix(b.column("xm"), wm)))
            return [np.bincount(_bin(z[free]), minlength=SCORE_BINS) for z in scores]

        out = []
        for counts in _sums(rows, [(SCORE_BINS,), (SCORE_BINS,)], part):
            upto = np.cumsum(counts)
            low = int(np.searchsorted(upto, confident * upto[-1]))  # this bin holds the last row of the lower end
            high = int(np.searchsorted(upto, (1 - confident) * upto[-1], "right"))
            edge = np.arange(SCORE_BINS + 1) * (2 * SCORE_RANGE / SCORE_BINS) - SCORE_RANGE
            out.append((float(edge[min(low, SCORE_BINS - 1) + 1]), float(edge[min(high, SCORE_BINS - 1)])))
        return out

    def fit(pool: DataFrame, teach: bool) -> tuple[int, int]:
        """Newton steps of both views in the same passes; with ``teach`` each also learns what the other is sure of."""
        text, meta = model.text, model.meta
        teachers = QualityModel(View(text.mean, text.scale, text.weights.copy(), text.slope, text.offset), View(meta.mean, meta.scale, meta.weights.copy(), meta.slope, meta.offset), model.prior, True)
        (low_t, high_t), (low_m, high_m) = ends(teachers) if teach else ((0.0, 0.0), (0.0, 0.0))
        base = float(_sigmoid(np.array([teachers.prior]))[0])
        taught = (0, 0)
        for _ in range(steps):
            own_t, own_m = model.text.weights, model.meta.weights

            def part(b: pa.RecordBatch) -> list[np.ndarray]:
                xt, xm = _matrix(b.column("xt"), wt), _matrix(b.column("xm"), wm)
                y = b.column("y").to_numpy(zero_copy_only=False).astype(float)
                known = ~np.isnan(y) & (b.column("fold").to_numpy() > 0)
                zt, zm = teachers.text.score(xt), teachers.meta.score(xm)
                open_rows = np.isnan(y) & teach
                (pt, told_t), (pm, told_m) = pseudo_labels(zt, low_t, high_t, base), pseudo_labels(zm, low_m, high_m, base)
                w_meta, w_text = (np.where(known, 1.0, np.where(open_rows, told, 0.0)) for told in (told_t, told_m))
                y_meta, y_text = np.where(known, y, pt), np.where(known, y, pm)
                gt, ht = _newton((xt - text.mean) / text.scale, y_text, w_text, own_t)
                gm, hm = _newton((xm - meta.mean) / meta.scale, y_meta, w_meta, own_m)
                return [gt, ht, gm, hm, np.array([np.sum(open_rows & (w_meta > 0)), np.sum(open_rows & (w_text > 0))])]

            gt, ht, gm, hm, told = _sums(pool, [(wt,), (wt, wt), (wm,), (wm, wm), (2,)], part)
            taught = (int(told[0]), int(told[1]))
            model.text = View(text.mean, text.scale, own_t + _step(gt, ht, own_t), 1.0, 0.0)
            model.meta = View(meta.mean, meta.scale, own_m + _step(gm, hm, own_m), 1.0, 0.0)
        return taught

    def calibrate() -> None:
        """Slope and offset of each view's scores, and the rate of good rows, on the fold kept apart."""
        line = {"t": np.array([1.0, 0.0]), "m": np.array([1.0, 0.0])}
        text, meta = model.text, model.meta
        for _ in range(steps):
            now = {k: v.copy() for k, v in line.items()}

            def part(b: pa.RecordBatch) -> list[np.ndarray]:
                y = b.column("y").to_numpy(zero_copy_only=False).astype(float)
                out = []
                for k, own, col, width in (("t", text, "xt", wt), ("m", meta, "xm", wm)):
                    z = np.clip(own.raw(_matrix(b.column(col), width)), -8, 8)
                    x = np.stack([z, np.ones(len(z))], 1)
                    out += [*_newton(x, y, np.ones(len(y)), now[k])]
                return [*out, np.array([len(y), y.sum()])]

            gt, ht, gm, hm, seen = _sums(held, [(2,), (2, 2), (2,), (2, 2), (2,)], part)
            line["t"] = now["t"] + _step(gt, ht, now["t"] - [1, 0], LINE_RIDGE)
            line["m"] = now["m"] + _step(gm, hm, now["m"] - [1, 0], LINE_RIDGE)
        good = (seen[1] + 1) / (seen[0] + 2)
        model.prior = float(np.log(good / (1 - good)))
        model.text.slope, model.text.offset = max(line["t"][0], 0.0), line["t"][1]
        model.meta.slope, model.meta.offset = max(line["m"][0], 0.0), line["m"][1]

    fit(fit_rows, False)
    calibrate()
    for _ in range(rounds):
        model.taught.append(fit(rows, True))
        calibrate()
    return model


def _step(gradient: np.ndarray, curvature: np.ndarray, at: np.ndarray, ridge: float = RIDGE) -> np.ndarray:
    """A ridge Newton step of bounded length."""
    step = np.linalg.solve(curvature + ridge * np.eye(len(at)), gradient - ridge * at)
    return step / max(1.0, np.abs(step).max() / 4)


def score_documents(docs: DataFrame, model: QualityModel, threshold: float = 0.5) -> DataFrame:
    """doc_id, p_good, p_text, p_meta and keep of every row.

    Null text counts as empty, null metadata as values of their own; very long
    texts are read block by block, whole; rows may repeat; an empty table gives
    an empty result; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            both, t, m = (_sigmoid(z) for z in model.log_odds(*_batch_features(b)))
            keep = both >= threshold if model.usable else np.ones(len(both), bool)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(both), pa.array(t), pa.array(m), pa.array(keep)], names=["doc_id", "p_good", "p_text", "p_meta", "keep"])

    return docs.select("doc_id", "text", "lang", "source", F.col("n_chars").cast("double")).mapInArrow(run, "doc_id long, p_good double, p_text double, p_meta double, keep boolean")


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that the model trained on them keeps; all columns, judged row by row."""
    model = train(docs, labels)
    schema = StructType(docs.schema.fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            both, *_ = model.log_odds(*_batch_features(b))
            yield b.filter(pa.array(_sigmoid(both) >= threshold if model.usable else np.ones(b.num_rows, bool)))
        give_back()

    return docs.mapInArrow(run, schema)
