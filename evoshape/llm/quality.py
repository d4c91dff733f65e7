"""Quality classifier: a sparse ensemble of rules.

Statistics of a text (never its labels, language, source or id) feed shallow trees, boosted on the labelled
sample.  Every path from a root to a node is a conjunctive rule; a lasso logistic fit over all rules keeps few
of them, and those are compiled into one Spark column expression.  Only a bounded sample of labelled rows
reaches the driver (``max_rows``); the statistics and the scores cover every row.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evoshape.llm.shared import settle
from evoshape.llm.textops import Words, blocks, released, utf8, window_hashes

STATS = (
    "log_words", "word_length", "upper", "digit", "symbol", "bang", "bar", "comma", "stop", "line", "high_bytes",
    "distinct", "repeat", "distinct_grams", "title", "line_repeat", "long_words",
)
#: Labelled rows that may reach the driver.
MAX_ROWS = 20_000
TREES, DEPTH, BINS = 40, 3, 24


def _class(chars: str) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(chars.encode())] = True
    return out


_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_HIGH = np.zeros(256, bool)
_HIGH[128:] = True
_BYTE_CLASSES = {"upper": _UPPER, "digit": _DIGIT, "symbol": _class("#$%&*@^~+=<>{}[]\\/_"), "bang": _class("!?"), "bar": _class("|"), "comma": _class(",;:"), "stop": _class("."), "line": _class("\n"), "high_bytes": _HIGH}


def text_statistics(raw: np.ndarray, off: np.ndarray) -> np.ndarray:
    """One row of STATS for each text; all zero for a text without words. Shares are of bytes, words or windows."""
    n = len(off) - 1
    out = np.zeros((n, len(STATS)))
    at = {s: k for k, s in enumerate(STATS)}
    w = Words(raw, off)
    words = np.diff(w.first)
    some = np.maximum(words, 1)
    n_bytes = np.maximum(np.diff(off), 1)
    per_text = lambda flags, first: np.diff(np.concatenate([[0], np.cumsum(flags)])[first])
    for name, table in _BYTE_CLASSES.items():
        out[:, at[name]] = per_text(table[raw], off) / n_bytes
    out[:, at["log_words"]] = np.log1p(words)
    length = w.end - w.start
    out[:, at["word_length"]] = per_text(length, w.first) / some
    out[:, at["long_words"]] = per_text(length > 14, w.first) / some
    out[:, at["title"]] = per_text(_UPPER[raw[w.start]], w.first) / some if len(w.start) else 0
    row = w.rows()
    if len(row):
        same = np.zeros(len(row), bool)
        same[1:] = (w.hash[1:] == w.hash[:-1]) & (row[1:] == row[:-1])
        out[:, at["repeat"]] = per_text(same, w.first) / some
        out[:, at["distinct"]] = _distinct(row, w.hash, n) / some
        k = 4
        grams = window_hashes(w.hash, k)
        if len(grams):
            inside = row[: len(grams)] == row[k - 1 :]
            total = np.bincount(row[: len(grams)][inside], minlength=n)
            out[:, at["distinct_grams"]] = np.where(total > 0, _distinct(row[: len(grams)][inside], grams[inside], n) / np.maximum(total, 1), 1.0)
    # lines: hashed by the words in them
    if len(row):
        breaks = np.cumsum(raw == 10)
        line_of = breaks[w.start]
        new = np.ones(len(row), bool)
        new[1:] = (line_of[1:] != line_of[:-1]) | (row[1:] != row[:-1])
        first = np.flatnonzero(new)
        place = np.arange(len(row)) - np.repeat(first, np.diff(np.append(first, len(row))))
        mixed = w.hash * (np.uint64(2) * place.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
        lines = np.add.reduceat(mixed, first)
        total = np.bincount(row[first], minlength=n)
        out[:, at["line_repeat"]] = np.where(total > 0, 1 - _distinct(row[first], lines, n) / np.maximum(total, 1), 0.0)
    out[words == 0] = 0
    return out


def _distinct(row: np.ndarray, value: np.ndarray, n: int) -> np.ndarray:
    """Distinct values in each row."""
    key = (row.astype(np.uint64) << np.uint64(42)) | (value >> np.uint64(22))
    key.sort()
    new = np.ones(len(key), bool)
    new[1:] = key[1:] != key[:-1]
    return np.bincount((key[new] >> np.uint64(42)).astype(np.int64), minlength=n)


def statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None) -> DataFrame:
    """Per row: doc_id, STATS, and the carried columns (default: none) in a struct ``row``."""
    carried = F.struct(*[docs[c] for c in carry]).alias("row") if carry else None
    src = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"), *([carried] if carry else []))
    fields = ", ".join(f"{s} double" for s in STATS)
    names = ["doc_id", *STATS] + ["row"] * bool(carry)

    def run(batches):
        for b in batches:
            raw, off = utf8(b.column(1))
            for i, j in blocks(off):
                x = text_statistics(raw[off[i] : off[j]], off[i : j + 1] - off[i])
                cols = [b.column(0).slice(i, j - i), *(pa.array(x[:, k]) for k in range(len(STATS)))]
                yield pa.RecordBatch.from_arrays(cols + ([b.column(2).slice(i, j - i)] if carry else []), names)

    tail = f", row {src.schema['row'].dataType.simpleString()}" if carry else ""
    return src.mapInArrow(lambda b: released(run(b)), f"doc_id long, {fields}{tail}")


# -- trees, rules, lasso ---------------------------------------------------------------------------

Rule = tuple[tuple[int, bool, float], ...]  # (statistic, True for above / False for at most, threshold)


def _tree(x: np.ndarray, grad: np.ndarray, cuts: list[np.ndarray], features: np.ndarray, depth: int, at: Rule, out: list[Rule], pred: np.ndarray, rows: np.ndarray) -> None:
    """Grows one tree on the gradient; records every path; adds leaf means to pred."""
    best = None
    if depth and len(rows) >= 40:
        g = grad[rows]
        total, n = g.sum(), len(rows)
        for f in features:
            b = np.searchsorted(cuts[f], x[rows, f], "left")
            c = np.cumsum(np.bincount(b, minlength=len(cuts[f]) + 1))[:-1]
            s = np.cumsum(np.bincount(b, g, len(cuts[f]) + 1))[:-1]
            ok = (c >= 12) & (n - c >= 12)
            if ok.any():
                gain = np.where(ok, s**2 / np.maximum(c, 1) + (total - s) ** 2 / np.maximum(n - c, 1), -1)
                k = int(gain.argmax())
                if best is None or gain[k] > best[0]:
                    best = (gain[k], f, cuts[f][k])
        if best and best[0] - total**2 / n < 1e-6 * n:
            best = None
    if best is None:
        pred[rows] += grad[rows].mean()
        return
    _, f, cut = best
    left = x[rows, f] <= cut
    for above, part in ((False, rows[left]), (True, rows[~left])):
        rule = (*at, (int(f), above, float(cut)))
        out.append(rule)
        _tree(x, grad, cuts, features, depth - 1, rule, out, pred, part)


def _canonical(rule: Rule) -> Rule:
    """The tightest bound for each statistic and side, in order."""
    tight: dict[tuple[int, bool], float] = {}
    for f, above, cut in rule:
        k = (f, above)
        tight[k] = cut if k not in tight else max(tight[k], cut) if above else min(tight[k], cut)
    return tuple((f, above, cut) for (f, above), cut in sorted(tight.items()))


def _holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for f, above, cut in rule:
        out &= (x[:, f] > cut) if above else (x[:, f] <= cut)
    return out


class RuleEnsemble:
    """Rules with logistic weights."""

    def __init__(self, rules: list[tuple[Rule, float]], bias: float):
        self.rules, self.bias = rules, bias

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.bias)
        for rule, weight in self.rules:
            z += weight * _holds(rule, x)
        return 1 / (1 + np.exp(-z))

    def column(self) -> Column:
        """The score as one column expression over the columns STATS."""
        z = F.lit(self.bias)
        for rule, weight in self.rules:
            test = F.lit(True)
            for f, above, cut in rule:
                c = F.col(STATS[f])
                test = test & ((c > F.lit(cut)) if above else (c <= F.lit(cut)))
            z = z + F.when(test, F.lit(weight)).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-z))


def fit_rules(x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = DEPTH, penalty: float = 0.002, steps: int = 400, seed: int = 3) -> RuleEnsemble:
    """Boosted trees for the rules, then lasso logistic weights by accelerated proximal gradient. Without both labels: the smoothed share alone."""
    share = (y.sum() + 1) / (len(y) + 2)
    prior = math.log(share / (1 - share))
    if len(y) < 40 or y.min() == y.max():
        return RuleEnsemble([], prior)
    r = np.random.default_rng(seed)
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0.02, 0.98, BINS))) for f in range(x.shape[1])]
    margin = np.full(len(y), prior)
    found: list[Rule] = []
    for _ in range(trees):
        grad = y - 1 / (1 + np.exp(-margin))
        features = r.choice(x.shape[1], max(4, x.shape[1] * 2 // 3), replace=False)
        rows = np.sort(r.choice(len(y), max(40, len(y) * 3 // 4), replace=False))
        pred = np.zeros(len(y))
        paths: list[Rule] = []
        _tree(x, grad, cuts, features, depth, (), paths, pred, rows)
        margin += 2.0 * pred
        found += paths
    rules = list(dict.fromkeys(_canonical(p) for p in found))
    a = np.stack([_holds(p, x) for p in rules], 1)
    support = a.mean(0)
    keep = (support > 0.002) & (support < 0.998)
    rules, a = [p for p, k in zip(rules, keep) if k], a[:, keep].astype(np.float32)
    a, y = a, y.astype(np.float32)
    scale = np.sqrt(a.mean(0) * (1 - a.mean(0))) + 1e-3
    a /= scale.astype(np.float32)
    v = np.ones(a.shape[1], np.float32)
    for _ in range(15):
        v = a.T @ (a @ v)
        v /= np.linalg.norm(v)
    step = 1 / (0.25 * float(np.linalg.norm(a @ v)) ** 2 / len(y) + 0.25)
    w, u, b, ub, t = np.zeros(a.shape[1]), np.zeros(a.shape[1]), prior, prior, 1.0
    for _ in range(steps):
        e = 1 / (1 + np.exp(-(a @ u.astype(np.float32) + ub))) - y
        new = u - step * (a.T @ e) / len(y)
        new = np.sign(new) * np.maximum(np.abs(new) - step * penalty, 0)
        nb = ub - step * float(e.mean())
        t2 = (1 + math.sqrt(1 + 4 * t * t)) / 2
        u, ub = new + (t - 1) / t2 * (new - w), nb + (t - 1) / t2 * (nb - b)
        w, b, t = new, nb, t2
    return RuleEnsemble([(p, float(c / s)) for p, c, s in zip(rules, w, scale) if abs(c) > 1e-6], float(b))


def held_out(id_column: Column) -> Column:
    """True for the rows whose labels are never learned from."""
    return F.crc32(id_column.cast("string").cast("binary")) % 5 == 0


def _chosen(labels: DataFrame, max_rows: int) -> DataFrame:
    """(doc_id, quality) of at most ``max_rows`` labelled ids outside the held-out fold, those with the smallest hash of their id."""
    marked = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).filter("doc_id is not null and quality in (0, 1)")
    return marked.filter(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)


def fit(stats: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> RuleEnsemble:
    """Fits on at most ``max_rows`` labelled ids outside the held-out fold. Of rows that repeat an id, the one with the least statistics counts."""
    rows = stats.join(F.broadcast(_chosen(labels, max_rows)), "doc_id").groupBy("doc_id").agg(F.min(F.struct(*STATS)).alias("x"), F.min("quality").alias("quality"))  # at most max_rows labels
    rows = rows.select("doc_id", "quality", "x.*").toArrow()
    order = np.argsort(rows.column("doc_id").to_numpy(), kind="stable")
    x = np.stack([rows.column(s).to_numpy()[order] for s in STATS], 1) if rows.num_rows else np.zeros((0, len(STATS)))
    return fit_rules(x, rows.column("quality").to_numpy()[order].astype(float))


def score_documents(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, max_rows: int = MAX_ROWS) -> DataFrame:
    """Per row: doc_id, held_out, score in 0..1 and predicted. Null and empty texts have all-zero statistics and get a score too; a null id is not held out."""
    stats = settle(statistics(docs))
    model = fit(stats, labels, max_rows)
    scored = stats.withColumn("score", model.column())
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, max_rows: int = MAX_ROWS) -> DataFrame:
    """The rows of ``docs`` with a score of at least the threshold, all columns unchanged. Statistics are made for each row anew beside its columns, so repeated ids cannot mix. Null and empty texts have a score like any other; an empty table gives no rows."""
    named = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    model = fit(statistics(named.join(F.broadcast(_chosen(labels, max_rows).select("doc_id")), "doc_id", "left_semi")), labels, max_rows)
    full = statistics(docs, carry=docs.columns)
    return full.filter(model.column() >= threshold).select("row.*")
