"""Toxicity by a support vector machine on a gapped subsequence string kernel with Nyström landmarks.

Contract of :func:`score_documents`
    * a text is a bag of windows; its margin is the largest margin of a window, its score a logistic of that, 0 to 1;
    * windows are words, lower-cased and stripped of characters that are no letters or digits, so inserted punctuation falls away; look-alike
      digits inside words become letters; runs of single characters are joined, also across lone signs, so spaced-out words are whole;
      other inserted or dropped letters are the kernel's gaps; long words give overlapping windows. Two neighbouring words are a window
      too where the first opens a phrase that was learnt as toxic. The whole text is read, of any length;
    * null and blank texts have no windows and get the score of the lowest margin; repeated rows get equal scores; an empty table gives an
      empty result; only the text column is read for scores, and other columns may have any name but that of the score.
:func:`fit`
    * learns from labelled rows; about ``max_docs`` of them, those with the smallest hash of their id (the one documented bound); rows with null
      labels or texts teach nothing; with one class only, the model is a constant.

Kernel. k(s, t) sums over all subsequences u of ``p`` characters decay**(span in s + span in t), normalised to k(s, s) = 1. The classifier is linear in the
Nyström features K(x, landmarks) K(landmarks, landmarks)**-1/2. As these are sums over the landmarks, its decision on a window
collapses into one weight per subsequence (a table of bounded size), which is what workers get.

Training on labelled texts. The kernel of texts is pooled by the largest margin of a window, as a single insult in a long text would vanish in a mean:
a clean text should have all its windows below -1, a toxic one a window above 1. That is solved in rounds: each toxic text stands with the windows
that speak for it (first those whose counts in toxic and clean texts are beyond chance and more often toxic, if there are any, then the one with the largest margin), each clean text with the window that
speaks most against it, all those of former rounds included. All windows of all sampled texts take part; none is left out by length, rarity or number. Toxic texts that no
word explains stand with a pair of neighbouring words whose counts are beyond chance.

Scale: windows of the bounded sample are counted, scored and pooled in tables; the driver gets one window a labelled text and round at most, and
those beyond chance, each of which needs several toxic texts.
Scoring is one pass over the texts without a shuffle, with a bounded cache of margins per task, which goes at its end.
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from geosyn.llm.by_value import Kept, given_back, sent
from geosyn.storage import stored, swept

P, DECAY, CLASSES, WINDOW, STRIDE = 3, 0.6, 64, 12, 6
CACHE_WORDS = 600_000
#: Digits and signs that stand for letters.
LOOKALIKE = str.maketrans("013457@$", "oieastas")
_STRIP = re.compile(r"[\W_]+")


def canonical(word: str) -> str:
    w = word.lower()
    if not w.isalpha():
        if not w.isdigit() and any(c in "013457@$" for c in w):
            w = w.translate(LOOKALIKE)
        w = _STRIP.sub("", w)
    return w


def tokens_of(text: str | None) -> set[str]:
    """Distinct raw words, and runs of three or more single characters joined; lone signs between them do not end a run."""
    raw = (text or "").split()
    out = set(raw)
    if sum(len(w) == 1 for w in out) >= 2:
        run: list[str] = []
        for w in [*raw, "end"]:
            if len(w) == 1:
                if w.isalnum():
                    run.append(w)
            else:
                if len(run) >= 3:
                    out.add("".join(run))
                run = []
    return out


def words_of(text: str | None) -> set[str]:
    """Distinct canonical words."""
    return {canonical(w) for w in tokens_of(text)} - {""}


def windows_of(text: str | None) -> set[str]:
    """Distinct windows of single words."""
    return {p for w in words_of(text) for p in pieces(w)}


def pairs_of(text: str | None, openers: frozenset[str] | None = None) -> set[str]:
    """Distinct windows of two neighbouring words, of those only whose first word is an opener if openers are given."""
    words = [w for w in map(canonical, (text or "").split()) if w]
    return {f"{a[-WINDOW:]}_{b[:WINDOW]}" for a, b in zip(words, words[1:]) if openers is None or a in openers}


_SPOTS = Kept()


def _spots(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Index triples of a word of n characters and decay**span of each."""
    if n not in _SPOTS:
        at = np.array(list(combinations(range(n), P)), dtype=np.intp).reshape(-1, P)
        _SPOTS[n] = at, DECAY ** (at[:, -1] - at[:, 0] + 1)
    return _SPOTS[n]


def _codes(words: list[str]) -> np.ndarray:
    """Character classes of words of one length: a-z have their own, others share the rest by code."""
    flat = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4").reshape(len(words), -1).astype(np.int64)
    return np.where((flat >= 97) & (flat <= 122), flat - 97, 26 + flat % (CLASSES - 26))


def features(words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Subsequence ids (words x places), their decay weights, and 1/norm, for words of one length >= P."""
    codes = _codes(words)
    at, decay = _spots(codes.shape[1])
    ids = (codes[:, at[:, 0]] * CLASSES + codes[:, at[:, 1]]) * CLASSES + codes[:, at[:, 2]]
    return ids, decay, 1.0 / np.sqrt(self_kernel(codes))


def self_kernel(codes: np.ndarray) -> np.ndarray:
    """k(s, s) before normalising, by the gap-decay recursion over pairs of prefixes, for words of one length at once."""
    rows, n = codes.shape
    same = (codes[:, :, None] == codes[:, None, :]).astype(np.float32) * np.float32(DECAY**2)
    later = np.triu(DECAY ** np.maximum(0, np.subtract.outer(np.arange(n), np.arange(n)).T)).astype(np.float32)
    now = same
    for _ in range(P - 1):
        along = (now.reshape(-1, n) @ later).reshape(rows, n, n)
        both = (np.ascontiguousarray(along.transpose(0, 2, 1)).reshape(-1, n) @ later).reshape(rows, n, n)
        now = np.zeros_like(both)
        now[:, 1:, 1:] = both[:, :-1, :-1]
        now *= same
    return now.sum(axis=(1, 2))


def pieces(word: str) -> list[str]:
    """A word as windows the kernel takes: short ones padded, long ones cut with overlap."""
    if not word:
        return []
    if len(word) < P:
        return [word + "_" * (P - len(word))]
    if len(word) <= WINDOW:
        return [word]
    return [word[k : k + WINDOW] for k in range(0, max(1, len(word) - STRIDE), STRIDE) if len(word[k : k + WINDOW]) >= P]


@dataclass
class Model:
    table: np.ndarray = field(default_factory=lambda: np.zeros(CLASSES**P, np.float32))
    bias: float = 0.0
    slope: float = 1.0
    shift: float = 0.0
    floor: float = -4.0
    openers: frozenset[str] = frozenset()

    def of_windows(self, windows: list[str]) -> np.ndarray:
        """Margin of each window, which the kernel takes as it is."""
        out = np.empty(len(windows))
        by_len: dict[int, list[int]] = {}
        for k, w in enumerate(windows):
            by_len.setdefault(len(w), []).append(k)
        for n, at in by_len.items():
            size = 2048 if n <= WINDOW else 128
            for a in range(0, len(at), size):
                part = at[a : a + size]
                ids, decay, inv = features([windows[k] for k in part])
                out[part] = (self.table[ids] @ decay.astype(np.float32)) * inv + self.bias
        return out

    def margins(self, words: list[str]) -> np.ndarray:
        """Largest margin over a word's windows."""
        out, owner, windows = np.full(len(words), -np.inf), [], []
        for k, w in enumerate(words):
            cut = pieces(w)
            windows += cut
            owner += [k] * len(cut)
        np.maximum.at(out, np.array(owner, np.intp), self.of_windows(windows))
        return out

    def probability(self, margin: np.ndarray) -> np.ndarray:
        z = self.slope * np.maximum(margin, self.floor) + self.shift
        return 1.0 / (1.0 + np.exp(-np.clip(z, -40, 40)))


def kernel_matrix(windows: list[str], landmarks: list[str]) -> np.ndarray:
    """Normalised kernel of each window with each landmark."""
    table = np.zeros((CLASSES**P, len(landmarks)), np.float32)
    for j, w in enumerate(landmarks):
        ids, decay, inv = features([w])
        np.add.at(table[:, j], ids[0], decay * inv[0])
    out = np.zeros((len(windows), len(landmarks)), np.float32)
    by_len: dict[int, list[int]] = {}
    for k, w in enumerate(windows):
        by_len.setdefault(len(w), []).append(k)
    for rows in by_len.values():
        for a in range(0, len(rows), 256):
            part = rows[a : a + 256]
            ids, decay, inv = features([windows[k] for k in part])
            for k, i, v in zip(part, ids, inv):
                out[k] = (decay.astype(np.float32) @ table[i]) * v
    return out


def copy_mark(words: set[str]) -> int:
    """Smallest hash of the longer words: copies and near copies of a text mostly share it, unrelated texts rarely do."""
    return min((zlib.crc32(w.encode("utf-8", "surrogatepass")) for w in words if len(w) >= 7), default=-1 - zlib.crc32(" ".join(sorted(words)).encode("utf-8", "surrogatepass")))


class Machine:
    """The SVM over windows that stand for texts; positive and negative: window → number of texts."""

    def __init__(self, landmarks: list[str]):
        self.marks = landmarks
        root = kernel_matrix(landmarks, landmarks).astype(float)
        vals, vecs = np.linalg.eigh((root + root.T) / 2)
        use = vals > 1e-4 * vals.max()
        self.white = vecs[:, use] / np.sqrt(vals[use])
        self.rows: dict[str, np.ndarray] = {}

    def train(self, positive: dict[str, int], negative: dict[str, int]) -> Model:
        new = [w for w in dict.fromkeys([*positive, *negative]) if w not in self.rows]
        if new:
            self.rows.update(zip(new, kernel_matrix(new, self.marks).astype(float) @ self.white))
        x = np.stack([self.rows[w] for w in [*positive, *negative]])
        y = np.r_[np.ones(len(positive)), -np.ones(len(negative))]
        # a window that many texts share weighs more, but not as many times
        beta, bias = svm(x, y, 1 + np.log(np.array([*positive.values(), *negative.values()], float)))
        model = Model(bias=bias)
        for a, w in zip(self.white @ beta, self.marks):
            ids, decay, inv = features([w])
            np.add.at(model.table, ids[0], (a * decay * inv[0]).astype(np.float32))
        return model


def svm(x: np.ndarray, y: np.ndarray, times: np.ndarray, cost: float = 20.0, steps: int = 60) -> tuple[np.ndarray, float]:
    """Squared-hinge linear SVM by Newton steps, classes weighted to equal mass."""
    x1 = np.c_[x, np.ones(len(x))]
    weight = np.where(y > 0, 0.5 / times[y > 0].sum(), 0.5 / times[y < 0].sum()) * times * len(y)
    w = np.zeros(x1.shape[1])
    ridge = np.r_[np.ones(x.shape[1]), 1e-3]
    for _ in range(steps):
        miss = 1 - y * (x1 @ w)
        on = miss > 0
        g = ridge * w - cost * x1[on].T @ (weight[on] * y[on] * miss[on])
        h = np.diag(ridge) + cost * (x1[on] * weight[on, None]).T @ x1[on]
        step = np.linalg.solve(h, g)
        size = 1.0
        old = _loss(w, x1, y, weight, ridge, cost)
        while size > 1e-4 and _loss(w - size * step, x1, y, weight, ridge, cost) > old:
            size /= 2
        w = w - size * step
        if np.abs(size * step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def _loss(w, x, y, weight, ridge, cost) -> float:
    miss = np.maximum(0, 1 - y * (x @ w))
    return float((ridge * w * w).sum() / 2 + cost * (weight * miss * miss).sum() / 2)


def calibrate(model: Model, margin: np.ndarray, label: np.ndarray) -> Model:
    """Logistic on the text margins by Newton steps; the classes count as they are, so 0.5 is the likelier label."""
    known = np.isfinite(margin)
    m, y = margin[known], label[known].astype(float)
    if len(np.unique(y)) < 2:
        return model
    model.floor = float(np.quantile(m, 0.001))
    x = np.c_[np.maximum(m, model.floor), np.ones(len(m))]
    # smoothed targets keep the slope finite when the margins part the classes wholly
    t = np.where(y > 0, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))
    w = np.array([1.0, 0.0])
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (p - t) + np.array([1e-3, 0]) * w
        h = (x * (p * (1 - p) + 1e-9)[:, None]).T @ x + np.diag([1e-3, 1e-9])
        step = np.linalg.solve(h, g)
        w = w - np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-6:
            break
    model.slope, model.shift = float(w[0]), float(w[1])
    return model


def text_margins(texts: DataFrame, model: Model, keep: list[str], text_col: str = "text", out_col: str = "margin") -> DataFrame:
    """The kept columns, and the margin of the whole text (-inf: no words)."""
    unpack = sent(texts.sparkSession, model)  # a table of fixed size
    # a kept text is sent to the workers once
    own = text_col in keep and isinstance(texts.schema[text_col].dataType, T.StringType)
    src = texts.select(*keep) if own else texts.select(*keep, F.col(text_col).cast("string").alias("__text"))
    at = keep.index(text_col) if own else len(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict[str, float] = {}
        m = unpack()
        for b in batches:
            out = np.full(b.num_rows, -np.inf)
            for a in range(0, b.num_rows, 64):
                whole = [t.as_py() for t in b.column(at).slice(a, 64)]
                docs = [tokens_of(t) for t in whole]
                new = list(set().union(*docs) - cache.keys())
                if len(cache) + len(new) > CACHE_WORDS:
                    cache.clear()
                    new = list(set().union(*docs))
                cache.update(zip(new, m.margins([canonical(w) for w in new]).tolist()))
                for k, d in enumerate(docs):
                    if d:
                        out[a + k] = max(map(cache.__getitem__, d))
                    if m.openers and (phrases := pairs_of(whole[k], m.openers)):
                        out[a + k] = max(out[a + k], m.of_windows(list(phrases)).max())
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], pa.array(out)], names=[*keep, out_col])
        cache.clear()
        given_back()  # the worker lives on in later stages

    return src.mapInArrow(run, T.StructType([*(src.schema[c] for c in keep), T.StructField(out_col, T.DoubleType())]))


def _draw(id_col: str) -> Column:
    return F.pmod(F.xxhash64(F.col(id_col), F.lit(3)), F.lit(1 << 40))


def _share(n: int, most: int) -> int:
    """Draws below this are about ``most`` of n."""
    return int((1 << 40) * min(1.0, most / max(1, n)))


def _exploded(sample: DataFrame, cut: str, openers: frozenset[str] | None = None) -> DataFrame:
    """tid, label, h (a hash of the window), w: a row for each distinct window of a text; cut: words or pairs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for a in range(0, b.num_rows, 256):
                part = b.slice(a, 256)
                found = [sorted(windows_of(t.as_py()) if cut == "words" else pairs_of(t.as_py(), openers)) for t in part.column(2)]
                at = pa.array(np.repeat(np.arange(len(found)), [len(f) for f in found]))
                yield pa.RecordBatch.from_arrays([part.column(0).take(at), part.column(1).take(at), pa.array([w for f in found for w in f], pa.string())], names=["tid", "label", "w"])

    rows = sample.select("tid", "label", "text").mapInArrow(run, "tid long, label int, w string")
    return rows.select("tid", "label", F.xxhash64("w").alias("h"), "w")


def _evidence(base: float) -> Column:
    """Evidence of a window's counts t (toxic texts) and c (clean texts) against chance: a Chernoff bound, 0 if it is not above the base."""
    p = F.col("t") / (F.col("t") + F.col("c"))
    rest = F.when(p < 1, (1 - p) * F.log((1 - p) / F.lit(1 - base))).otherwise(F.lit(0.0))
    return F.when(p > base, (F.col("t") + F.col("c")) * (p * F.log(p / F.lit(base)) + rest)).otherwise(F.lit(0.0))


def _counted(windows: DataFrame) -> DataFrame:
    return windows.groupBy("h").agg(F.min("w").alias("w"), F.sum("label").alias("t"), F.sum(1 - F.col("label")).alias("c"))


def _scored(counts: DataFrame, model: Model) -> DataFrame:
    """h, margin for every distinct window."""
    unpack = sent(counts.sparkSession, model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = unpack()
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(m.of_windows(b.column(1).to_pylist()))], names=["s_h", "margin"])

    return counts.select("h", "w").mapInArrow(run, "s_h long, margin double")


def _best(windows: DataFrame, scored: DataFrame) -> DataFrame:
    """tid, label, margin, h: of each text the window with the largest margin."""
    met = windows.select("tid", "label", "h").join(scored, F.col("h") == F.col("s_h"))
    best = met.groupBy("tid", "label").agg(F.max(F.struct("margin", "h")).alias("b"))
    return best.select("tid", "label", F.col("b.margin").alias("margin"), F.col("b.h").alias("h"))


def _stand(best: DataFrame, counts: DataFrame) -> list:
    """label, w, n (texts for which it stands), c, margin: a row a window at most for each text."""
    per = best.groupBy("label", "h").agg(F.count(F.lit(1)).alias("n"), F.max("margin").alias("margin"))
    return per.join(counts.select(F.col("h").alias("c_h"), "w", "c"), F.col("h") == F.col("c_h")).select("label", "w", "n", "c", "margin").collect()


def _phrases(sample: DataFrame, best: DataFrame, n_clean: int) -> tuple[dict[str, int], frozenset[str]]:
    """Pairs of neighbouring words that stand for the toxic texts below a margin of zero, and the words that open them."""
    left = stored(sample.join(best.filter("label = 1 AND margin < 0").select(F.col("tid").alias("b_tid")), F.col("tid") == F.col("b_tid"), "left_semi"), "toxicity-left")
    n = left.count()
    if n < 3:
        return {}, frozenset()
    mine = stored(_exploded(left, "pairs"), "toxicity-pairs")
    often = mine.groupBy("h").agg(F.min("w").alias("o_w"), F.count(F.lit(1)).alias("t")).filter("t >= 3").select(F.col("h").alias("o_h"), "o_w", "t")
    often = stored(often, "toxicity-often")
    clean = _exploded(sample.filter("label = 0"), "pairs").join(often.select("o_h"), F.col("h") == F.col("o_h"), "left_semi").groupBy(F.col("h").alias("c_h")).agg(F.count(F.lit(1)).alias("c"))
    rated = often.join(clean, F.col("o_h") == F.col("c_h"), "left").select("o_h", "o_w", "t", F.coalesce("c", F.lit(0)).alias("c"))
    rated = rated.withColumn("evidence", _evidence(n / (n + n_clean))).filter(F.col("evidence") > math.log(max(1, mine.select("h").distinct().count())) + 2)
    stands = mine.join(rated, F.col("h") == F.col("o_h")).groupBy("tid").agg(F.max(F.struct("evidence", "o_w"))["o_w"].alias("w")).groupBy("w").count().collect()
    return {r[0]: r[1] for r in stands}, frozenset(r[0].split("_")[0] for r in stands)


def fit(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_docs: int | None = 20_000, landmarks: int = 200, rounds: int = 4) -> Model:
    """Model from labelled(id, text, label). ``max_docs`` None: the rows are bounded already."""
    spark = labelled.sparkSession
    with swept(spark):
        rows = labelled.filter(F.col(label_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(text_col).cast("string").alias("text"), (F.col(label_col).cast("int") == 1).cast("int").alias("label"), _draw(id_col).alias("h"))
        if max_docs is not None:
            rows = rows.filter(F.col("h") < _share(rows.count(), max_docs))

        def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array([copy_mark(words_of(t.as_py())) for t in b.column(0)], pa.int64())], names=["text", "label", "h", "mark"])

        # copies of one text would pass its rare words off as insults: one text of each mark and label teaches
        marked = rows.repartition(24).mapInArrow(mark, "text string, label int, h long, mark long")
        sample = marked.groupBy("mark", "label").agg(F.min_by("text", "h").alias("text")).select(F.monotonically_increasing_id().alias("tid"), "label", "text")
        return _learn(stored(sample, "toxicity-sample"), landmarks, rounds)


def _learn(sample: DataFrame, landmarks: int, rounds: int) -> Model:
    """The rounds over sample(tid, label, text)."""
    n = {r[0]: r[1] for r in sample.groupBy("label").count().collect()}
    if not n.get(1) or not n.get(0):
        return Model(shift=4.0 if n.get(1) else -4.0, slope=0.0)
    windows = stored(_exploded(sample, "words"), "toxicity-windows")
    counts = stored(_counted(windows), "toxicity-counts")
    # at first a toxic text stands with all its windows whose counts speak for it beyond chance; if some are in more toxic than clean texts, with those only,
    # as a frequent ordinary word that leans a little to toxic texts would draw most clean ones along; if no text has one, with that of most evidence
    rated = stored(counts.filter("t > 0").select(F.col("h").alias("e_h"), "w", "t", "c", _evidence(n[1] / (n[1] + n[0])).alias("e")), "toxicity-rated")
    bar = math.log(max(1, counts.count())) + 2
    beyond = rated.filter(F.col("e") > bar).orderBy(F.desc("e"), "w").select("w", "t", "c").collect()
    sure = first = [r for r in beyond if r["t"] > r["c"]] or beyond
    if not sure:
        best = windows.filter("label = 1").select("tid", "h").join(rated, F.col("h") == F.col("e_h")).groupBy("tid").agg(F.max(F.struct("e", "w", "t", "c")).alias("b"))
        first = best.select("b.*").distinct().orderBy(F.desc("e"), "w").limit(20).select("w", "t", "c").collect()
    positive = {r["w"]: r["t"] for r in first}
    drawn = windows.filter("label = 0").groupBy("tid").agg(F.min_by("h", F.xxhash64("h", "tid")).alias("d_h")).select("d_h").distinct()
    drawn = counts.filter("c > 0").join(drawn, F.col("h") == F.col("d_h"), "left_semi").orderBy(F.xxhash64("h", F.lit(5))).select("w", "c").collect()  # a row a clean text at most
    negative = {r["w"]: r["c"] for r in drawn if r["w"] not in positive}
    if not positive or not negative:
        return Model(shift=-4.0, slope=0.0)
    half = landmarks // 2
    machine = Machine(list(dict.fromkeys([*sorted(positive, key=lambda w: (-positive[w], w))[:half], *list(negative)[:half]])))
    phrases: dict[str, int] = {}
    openers: frozenset[str] = frozenset()
    for k in range(rounds):
        against = negative | {r["w"]: r["c"] for r in first if r["w"] in positive and r["c"]}
        model = machine.train(positive | phrases, against)
        best = stored(_best(windows, _scored(counts, model)), "toxicity-best")
        stands = _stand(best, counts)
        if k == 0:
            phrases, openers = _phrases(sample, best, n[0])
            if phrases:
                if not sure:  # pairs explain what no word does
                    positive, stands = {}, []
                # from here on pairs that begin with an opener are windows like others
                windows = stored(windows.unionByName(_exploded(sample, "pairs", openers)), "toxicity-windows")
                counts = stored(_counted(windows), "toxicity-counts")
                machine = Machine(list(dict.fromkeys([*machine.marks, *sorted(phrases)[:half]])))
        # clean texts stand with what looks most toxic in them, toxic texts with what the model sees in them
        negative |= {r["w"]: max(1, r["c"]) for r in stands if r["label"] == 0 and r["margin"] > -0.9 and r["w"] not in positive}
        seen = {r["w"]: r["n"] for r in stands if r["label"] == 1 and r["margin"] > 0 and r["c"] <= 0.25 * (r["n"] + r["c"])}
        positive = {w: max(v, positive.get(w, 0)) for w, v in (positive | seen).items() if w not in negative}
    model = machine.train(positive | phrases, negative)
    model.openers = openers
    got = text_margins(sample, model, ["label"]).toPandas()  # a row a text
    return calibrate(model, got["margin"].to_numpy(), (got["label"] == 1).to_numpy())


def score_documents(docs: DataFrame, model: Model, keep: list[str], text_col: str = "text", score_col: str = "score") -> DataFrame:
    """The kept columns and the score."""
    got = text_margins(docs, model, keep, text_col, "__margin")
    margin = F.greatest(F.col("__margin"), F.lit(model.floor))
    z = F.greatest(F.lit(-40.0), F.least(F.lit(40.0), margin * model.slope + model.shift))
    return got.select(*keep, (1.0 / (1.0 + F.exp(-z))).alias(score_col))


def held_out(id_col: str = "doc_id") -> Column:
    """Rows whose CRC-32 of the id as text leaves no remainder by five: never learnt from."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def teach(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_docs: int = 20_000) -> Model:
    """Fit on documents with labels, except held-out ones; contradictory labels of an id count as toxic.

    The sample is drawn from the labels, so that only ``max_docs`` ids or about are broadcast and only their texts move.
    """
    known = labels.filter(F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("l_id")).agg(F.max(label_col).alias("label"))
    known = known.filter(~held_out("l_id"))
    known = known.filter(_draw("l_id") < _share(known.count(), max_docs))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(known), F.col("id") == F.col("l_id"))
    return fit(rows, "id", "text", "label", None)
