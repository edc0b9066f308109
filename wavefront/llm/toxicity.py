"""Toxicity by a subsequence string-kernel SVM with Nystroem landmarks.

*Passages.*  A text becomes a stream of letters: lower case, a few digits and signs
read as letters, other signs skipped, one border between words, spelled-out runs of
single letters ("i d i o t") joined.  Its examples are passages of ``SPAN`` letters every
``STEP`` letters, which run across words and sentences.

*Kernel.*  A passage is described by its subsequences of four letters, gaps allowed up to
``REACH`` letters in all, each occurrence weighted ``DECAY`` to the number of skipped letters;
the kernel is the normalised product of two such descriptions.  An inserted, missing or
border character inside an insult costs a factor, not the match.

*Training.*  Examples carry their document's label.  A clean document is clean throughout; a
toxic one has at least one toxic passage, so training alternates between a squared-hinge
linear SVM on Nystroem features (kernel values times the inverse root of the landmark matrix)
and the choice of each toxic document's passages of largest margin.  The first choice follows the
SVM's first gradient step on whole documents; landmarks come from the chosen passages and from
the clean ones with the largest margins, which stay as examples.  In the last rounds a toxic
document no passage of which beats most clean documents teaches nothing, as labels err.  The
probability curve is placed on margins of documents left out of the fit (cross-fitting inside
the training rows); the constants below were chosen by the same ``left_out`` margins, on
training rows only.

*Scoring.*  Being linear in the landmarks, the decision function folds into one weight per
subsequence; with running sums of whole numbers a passage costs three subtractions, whatever
the number of landmarks, and a score does not depend on the batch it came in.

The fit sees at most ``FIT_TOXIC`` and ``FIT_CLEAN`` labelled documents (documented bounds; a hash
of the id chooses) of at most ``FIT_CHARS`` characters each and runs in one task on the executors;
only the folded weights reach the driver.  Scoring covers every text whole.

Defined cases: null and empty texts score as a text without letters; with no toxic labels
every score is 0; with no clean labels every score is the constant 1; null labels are
ignored; repeated rows, null ids and extra columns pass through; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import shared

ORDER, REACH, DECAY = 4, 6, 0.4
SPAN, STEP = 12, 3
FIT_TOXIC, FIT_CLEAN, FIT_CHARS = 800, 2000, 20_000
LANDMARKS, DRAWS, ROUNDS, FOLDS, COST = 256, 3, 5, 3, 10.0
FIRST, NEGATIVES, SPREAD = 2000, 800, 1500
SMALLEST, LENIENT, BEATEN, ALSO = 0.1, 3, 0.9, 0.5
THRESHOLD, SLOPE = 0.7, 3.0
BATCH_CHARS = 1 << 18
SCALE = 1 << 22
#: Digits and signs read as letters.
LOOKALIKES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s"}
GAPS = [g for g in itertools.product(range(1, REACH), repeat=ORDER - 1) if sum(g) < REACH]
BORDER, OTHER = 27, 28


def _letter_table() -> np.ndarray:
    codes = np.zeros(1 << 16, np.uint8)
    for point in range(len(codes)):
        c = chr(point)
        if c.isspace():
            codes[point] = BORDER
            continue
        base = LOOKALIKES.get(c, c)
        if "a" <= base <= "z":
            codes[point] = ord(base) - 96
        elif c.isalnum():
            codes[point] = OTHER + point % 4
    return codes


LETTERS = _letter_table()


def coded(texts: Iterable[str | None]) -> list[np.ndarray]:
    """Each text as letter codes with a border at both ends; a text without letters is empty."""
    low = [f" {(t or '').lower()} " for t in texts]
    points = np.frombuffer("".join(low).encode("utf-32-le", "surrogatepass"), np.uint32)
    doc = np.repeat(np.arange(len(low)), [len(t) for t in low])
    codes = np.where(points < len(LETTERS), LETTERS[points & 0xFFFF], (OTHER + points % 4).astype(np.uint8))
    # digits of words that are mostly digits are numbers and keys, not letters in disguise
    word = np.cumsum(codes == BORDER)
    digit = (points >= 48) & (points < 58)
    if digit.any():
        n = int(word[-1]) + 1
        numeric = 4 * np.bincount(word[digit], minlength=n) >= 3 * np.bincount(word[(codes > 0) & (codes != BORDER)], minlength=n)
        codes[digit & numeric[word]] = 0
    held = codes > 0
    codes, doc = codes[held], doc[held]
    edge = np.r_[True, doc[1:] != doc[:-1]] if len(doc) else np.zeros(0, bool)
    held = (codes != BORDER) | np.r_[True, codes[:-1] != BORDER][: len(codes)] | edge
    codes, doc = codes[held], doc[held]
    border = codes == BORDER
    if len(codes) > 4:  # borders between two single letters
        alone = np.zeros(len(codes), bool)
        alone[2:-2] = border[2:-2] & border[:-4] & border[4:] & (doc[:-4] == doc[4:])
        codes, doc = codes[~alone], doc[~alone]
    parts = np.split(codes, np.searchsorted(doc, np.arange(1, len(low)))) if low else []
    return [p if len(p) > 1 else p[:0] for p in parts]


def starts_of(n: int) -> np.ndarray:
    """Where the passages of ``n`` letters start; together they cover every letter."""
    return np.arange(0, max(1, n - (SPAN - STEP)), STEP) if n else np.zeros(0, np.int64)


def norm_of(length: np.ndarray) -> np.ndarray:
    """Norm of a passage's description, repeats of a subsequence counted one by one: a function of its length."""
    total = np.zeros(np.shape(length))
    for gap in GAPS:
        span = sum(gap) + 1
        total += np.maximum(np.asarray(length) - span + 1, 0) * DECAY ** (2 * (span - ORDER))
    return np.sqrt(np.maximum(total, 1e-12))


def occurrences(passages: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(passage, subsequence, weight) of every occurrence."""
    codes = np.concatenate([*passages, np.zeros(0, np.uint8)]).astype(np.int64)
    owner = np.repeat(np.arange(len(passages)), [len(p) for p in passages])
    rows, subs, weights = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
    for gap in GAPS:
        places = np.cumsum((0, *gap))
        n = len(codes) - places[-1]
        if n > 0:
            same = np.flatnonzero(owner[:n] == owner[places[-1] :])
            sub = np.zeros(len(same), np.int64)
            for p in places:
                sub = sub << 5 | codes[same + p]
            rows.append(owner[same])
            subs.append(sub)
            weights.append(np.full(len(same), DECAY ** (places[-1] - ORDER + 1)))
    return np.concatenate(rows), np.concatenate(subs), np.concatenate(weights)


def kernel(passages: list[np.ndarray], marks: list[np.ndarray]) -> np.ndarray:
    """Normalised kernel values, passages by landmarks."""
    rows, subs, weights = occurrences(marks)
    known, column = np.unique(subs, return_inverse=True)
    table = np.zeros((len(known) + 1, len(marks)), np.float32)
    np.add.at(table, (column, rows), weights / norm_of(np.array([len(m) for m in marks]))[rows])
    out = np.zeros((len(passages), len(marks)))
    for low in range(0, len(passages), 512):
        part = passages[low : low + 512]
        rows, subs, weights = occurrences(part)
        at = np.minimum(np.searchsorted(known, subs), max(0, len(known) - 1))
        hit = np.flatnonzero(known[at] == subs) if len(known) else np.zeros(0, np.int64)
        hit = hit[np.argsort(rows[hit], kind="stable")]
        if len(hit):
            edges = np.flatnonzero(np.r_[True, np.diff(rows[hit]) != 0])
            met = rows[hit[edges]]
            out[low + met] = np.add.reduceat(table[at[hit]] * weights[hit, None].astype(np.float32), edges) / norm_of(np.array([len(part[k]) for k in met]))[:, None]
    return out


@dataclass
class Model:
    """One weight per subsequence, a bias, and the logistic curve of the document margin."""

    subs: np.ndarray
    values: np.ndarray
    bias: float = 0.0
    slope: float = SLOPE
    middle: float = 0.0
    constant: float | None = None

    def tables(self) -> dict[int, np.ndarray]:
        """By an occurrence's span: its weights as whole numbers."""
        out = {}
        for span in range(ORDER, REACH + 1):
            out[span] = np.zeros(1 << 5 * ORDER, np.int32)
            out[span][self.subs] = np.rint(self.values * DECAY ** (span - ORDER) * SCALE)
        return out

    def probability(self, margin: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * (margin - self.middle), -500, 500)))


def passage_margins(codes: np.ndarray, first: np.ndarray, last: np.ndarray, tables: dict[int, np.ndarray], bias: float) -> np.ndarray:
    """Margins of the passages ``codes[first:last]`` from running sums over ``codes``."""
    c = codes.astype(np.int32)
    shifted = [c << 5 * (ORDER - 1 - k) for k in range(ORDER)]
    total = np.zeros(len(first), np.int64)
    for span, table in tables.items():
        n = len(c) - span + 1
        if n <= 0:
            continue
        here = np.zeros(n, np.int64)
        for gap in GAPS:
            if sum(gap) + 1 == span:
                places = np.cumsum((0, *gap))
                at = shifted[0][:n] + shifted[1][places[1] : places[1] + n]
                at += shifted[2][places[2] : places[2] + n]
                at += shifted[3][places[3] : places[3] + n]
                here += table[at]
        sums = np.zeros(n + 1, np.int64)
        np.cumsum(here, out=sums[1:])
        a = np.minimum(first, n)
        total += sums[np.maximum(np.minimum(last - span + 1, n), a)] - sums[a]
    return total / SCALE / norm_of(last - first) + bias


def margins_by_parts(codes: np.ndarray, first: np.ndarray, last: np.ndarray, tables: dict[int, np.ndarray], bias: float) -> np.ndarray:
    """The same for many passages in ascending order, a bounded stretch at a time."""
    out = np.empty(len(first))
    step = BATCH_CHARS // STEP
    for low in range(0, len(first), step):
        a, b = first[low : low + step], last[low : low + step]
        out[low : low + step] = passage_margins(codes[a[0] : b.max()], a - a[0], b - a[0], tables, bias)
    return out


def laid_out(docs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """All letters in one array, and (document, first, last) of every passage in it."""
    sizes = np.array([len(d) for d in docs], np.int64)
    begin = np.cumsum(sizes) - sizes
    counts = np.where(sizes > 0, -(-np.maximum(1, sizes - (SPAN - STEP)) // STEP), 0)
    doc = np.repeat(np.arange(len(docs)), counts)
    inside = (np.arange(len(doc)) - np.repeat(np.cumsum(counts) - counts, counts)) * STEP
    first = begin[doc] + inside
    return np.concatenate([*docs, np.zeros(0, np.uint8)]), doc, first, begin[doc] + np.minimum(inside + SPAN, sizes[doc])


def segments(codes: np.ndarray, most: int = BATCH_CHARS) -> list[np.ndarray]:
    """A long text in overlapping parts that have exactly its passages."""
    block = most // STEP * STEP
    if len(codes) <= block + SPAN:
        return [codes]
    return [codes[a : a + block + SPAN - STEP] for a in range(0, len(codes) - (SPAN - STEP), block)]


def document_margins(docs: list[np.ndarray], tables: dict[int, np.ndarray], bias: float) -> np.ndarray:
    """The largest margin among each document's passages; ``bias`` where it has none.  Memory is bounded by ``BATCH_CHARS``."""
    out = np.full(len(docs), -np.inf)
    batch, owners, held = [], [], 0

    def judge() -> None:
        codes, doc, first, last = laid_out(batch)
        if len(doc):
            np.maximum.at(out, np.array(owners)[doc], passage_margins(codes, first, last, tables, bias))

    for k, codes in enumerate(docs):
        for part in segments(codes):
            if held + len(part) > BATCH_CHARS and batch:
                judge()
                batch, owners, held = [], [], 0
            batch.append(part)
            owners.append(k)
            held += len(part)
    if batch:
        judge()
    return np.where(np.isfinite(out), out, bias)


def squared_hinge(x: np.ndarray, y: np.ndarray, cost: np.ndarray, steps: int = 50) -> tuple[np.ndarray, float]:
    """Linear SVM with squared hinge loss by Newton steps; the last coordinate is an (almost) unpunished bias."""
    x = np.c_[x, np.ones(len(x))]
    w = np.zeros(x.shape[1])
    ridge = np.eye(len(w))
    ridge[-1, -1] = 1e-6

    def loss(w: np.ndarray) -> float:
        return 0.5 * float(w @ ridge @ w) + 0.5 * float((cost * np.maximum(0, 1 - y * (x @ w)) ** 2).sum())

    now = loss(w)
    for _ in range(steps):
        active = y * (x @ w) < 1
        a, c = x[active], cost[active]
        target = np.linalg.solve(ridge + (a * c[:, None]).T @ a, (a * c[:, None]).T @ y[active])
        part = 1.0
        while part > 1e-4 and loss(w + part * (target - w)) > now + 1e-12:  # the step is damped where it overshoots
            part /= 2
        w = w + part * (target - w)
        before, now = now, loss(w)
        if before - now <= 1e-10 * max(1.0, before):
            break
    return w[:-1], float(w[-1])


def folded(marks: list[np.ndarray], coefficients: np.ndarray, bias: float) -> Model:
    """The decision function as one weight per subsequence."""
    rows, subs, weights = occurrences(marks)
    norm = norm_of(np.array([len(m) for m in marks]))
    known, column = np.unique(subs, return_inverse=True)
    return Model(known, np.bincount(column, weights / norm[rows] * coefficients[rows], len(known)), bias)


def trained(passages: list[np.ndarray], sign: np.ndarray, cost: np.ndarray, marks: list[np.ndarray]) -> Model:
    """A linear SVM on the Nystroem features of ``passages``, folded."""
    square = kernel(marks, marks)
    values, vectors = np.linalg.eigh((square + square.T) / 2)
    firm = values > SMALLEST
    root = vectors[:, firm] / np.sqrt(values[firm])
    w, bias = squared_hinge(kernel(passages, marks) @ root, sign, cost)
    return folded(marks, root @ w, bias)


def averaged(models: list[Model]) -> Model:
    """The mean decision function, folded likewise."""
    known, column = np.unique(np.concatenate([m.subs for m in models]), return_inverse=True)
    return Model(known, np.bincount(column, np.concatenate([m.values for m in models]), len(known)) / len(models), float(np.mean([m.bias for m in models])))


def without_copies(docs: list[np.ndarray], rows: int = 8, agree: int = 5, width: int = 8) -> np.ndarray:
    """Which documents to keep so that near copies do not count as separate evidence (agreeing min-hashes of letter runs)."""
    turns = np.random.default_rng(1).integers(1 << 62, size=rows, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    kept, seen = [], {}
    for k, codes in enumerate(docs):
        n = len(codes) - width + 1
        keys: list[tuple[int, int]] = [(-1, hash(codes.tobytes()))] * rows
        if n > 0:
            runs = np.zeros(n, np.uint64)
            for i in range(width):
                runs = (runs << np.uint64(5)) + codes[i : i + n]
            keys = []
            for i, turn in enumerate(turns):
                mixed = runs * turn
                keys.append((i, int((mixed ^ (mixed >> np.uint64(29))).min())))
        met: dict[int, int] = {}
        for key in keys:
            for other in seen.get(key, ()):
                met[other] = met.get(other, 0) + 1
        if max(met.values(), default=0) >= agree:
            continue
        kept.append(k)
        for key in dict.fromkeys(keys):
            seen.setdefault(key, []).append(k)
    return np.array(kept, np.int64)


def first_step(docs: list[np.ndarray], y: np.ndarray) -> Model:
    """The SVM's first gradient step from zero on whole documents: their normalised sets of gapless subsequences, rarer ones heavier."""
    sets = []
    for codes in docs:
        c, n = codes.astype(np.int64), len(codes) - ORDER + 1
        sets.append(np.unique(sum(c[k : k + n] << 5 * (ORDER - 1 - k) for k in range(ORDER))) if n > 0 else np.zeros(0, np.int64))
    owner = np.repeat(np.arange(len(docs)), [len(x) for x in sets])
    subs = np.concatenate(sets)
    size = 1 << 5 * ORDER
    held_by = np.bincount(subs, minlength=size)
    rarity = np.log(len(docs) / np.maximum(held_by, 1))[subs] * (held_by[subs] > 1)
    norm = np.sqrt(np.maximum(np.bincount(owner, rarity**2, len(docs)), 1e-12))
    share = np.where(y == 1, 1 / max(1, (y == 1).sum()), -1 / max(1, (y == 0).sum()))
    total = np.bincount(subs, rarity * (share / norm)[owner], size)
    known = np.flatnonzero(total)
    return Model(known, total[known] / max(np.abs(total).max(), 1e-12))


def peaks(margin: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Passages that no overlapping one of their document beats: an insult counts once, not once a shift."""
    out = np.ones(len(margin), bool)
    for k in range(1, SPAN // STEP):
        same = doc[k:] == doc[:-k]
        out[k:] &= ~same | (margin[k:] >= margin[:-k])
        out[:-k] &= ~same | (margin[:-k] >= margin[k:])
    return out


def alternate(docs: list[np.ndarray], y: np.ndarray, seed: int) -> Model:
    """Rounds of SVM and choice of passages; see the module's text."""
    rnd = np.random.default_rng(seed)
    codes, doc, first, last = laid_out(docs)
    toxic = y[doc] == 1
    bad, good = np.flatnonzero(toxic), np.flatnonzero(~toxic)
    spread = rnd.permutation(good)[:SPREAD]
    model, mined = first_step(docs, y), np.zeros(0, np.int64)

    def cut(places: np.ndarray) -> list[np.ndarray]:
        return [codes[first[p] : last[p]] for p in places]

    for turn in range(ROUNDS):
        margin = margins_by_parts(codes, first, last, model.tables(), model.bias)
        best = np.full(len(docs), -np.inf)
        np.maximum.at(best, doc, margin)
        clean = best[(y == 0) & np.isfinite(best)]
        line = np.quantile(clean, BEATEN) if len(clean) else -np.inf
        # a toxic document names its best passage, later only if that beats most clean documents', and others that do so
        peak = peaks(margin, doc)
        named = margin[bad] == best[doc[bad]]
        chosen = bad[named if turn < LENIENT else (best[doc[bad]] > line) & (named | peak[bad] & (margin[bad] > max(line, ALSO)))]
        if not len(chosen):
            chosen = bad[margin[bad] == best[doc[bad]]]
        chosen = rnd.permutation(chosen)[:FIRST]
        high = good[peak[good]]
        rivals = high[np.argsort(-margin[high], kind="stable")[:NEGATIVES]]
        mined = np.unique(np.r_[mined, rivals])
        negative = np.unique(np.r_[mined, spread])
        sample = np.r_[chosen, negative]
        sign = np.r_[np.ones(len(chosen)), -np.ones(len(negative))]
        cost = np.r_[np.full(len(chosen), COST * min(10.0, max(1.0, len(negative) / max(1, len(chosen))))), np.full(len(negative), COST)]
        seats = LANDMARKS * 2 // 3
        draws = []
        for _ in range(DRAWS if turn == ROUNDS - 1 else 1):
            marks = np.r_[rnd.permutation(chosen)[:seats], rnd.permutation(rivals[:LANDMARKS])[: LANDMARKS - min(seats, len(chosen))]]
            draws.append(trained(cut(sample), sign, cost, cut(marks)))
        model = averaged(draws)
    return model


def logistic(margin: np.ndarray, label: np.ndarray) -> tuple[float, float]:
    """(slope, middle) of the probability curve: ``THRESHOLD`` falls on the cut with the fewest errors, in its widest gap."""
    order = np.argsort(margin, kind="stable")
    m, y = margin[order], label[order]
    errors = np.cumsum(y) + np.r_[np.cumsum((1 - y)[::-1])[::-1][1:], 0]  # cut after position k: toxic below, clean above
    errors, gaps = errors[:-1], np.diff(m)
    best = errors == errors[gaps > 0].min() if (gaps > 0).any() else np.zeros(len(errors), bool)
    if not best.any():
        return SLOPE, float(m.max())
    k = int(np.argmax(np.where(best, gaps, -1)))
    return SLOPE, float((m[k] + m[k + 1]) / 2 - np.log(THRESHOLD / (1 - THRESHOLD)) / SLOPE)


def left_out(docs: list[np.ndarray], y: np.ndarray, folds: int = FOLDS, seed: int = 7) -> np.ndarray:
    """Each document's margin under a model that has not seen it."""
    fold = np.random.default_rng(seed).permutation(len(docs)) % folds
    out = np.zeros(len(docs))
    for k in range(folds):
        rest = np.flatnonzero(fold != k)
        if len(set(y[rest].tolist())) > 1:
            model = alternate([docs[i] for i in rest], y[rest], seed + k)
            mine = np.flatnonzero(fold == k)
            out[mine] = document_margins([docs[i] for i in mine], model.tables(), model.bias)
    return out


def fit(texts: list[str | None], labels: list[int], seed: int = 7) -> Model:
    """A model from labelled texts."""
    none = np.zeros(0, np.int64)
    y = np.array(labels, np.int64)
    if not (y == 1).any():
        return Model(none, np.zeros(0), constant=0.0)
    if not (y == 0).any():
        return Model(none, np.zeros(0), constant=1.0)
    docs = coded(texts)
    single = without_copies(docs)
    docs, y = [docs[k] for k in single], y[single]
    if len(set(y.tolist())) < 2 or not any(len(d) for d in docs):
        return Model(none, np.zeros(0), constant=float(np.mean(labels)))
    model = alternate(docs, y, seed)
    model.slope, model.middle = logistic(left_out(docs, y, seed=seed), (y == 1).astype(float))
    return model


# --- Spark ----------------------------------------------------------------------------


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 3 == 1


def training_rows(docs: DataFrame, labels: DataFrame, toxic: int = FIT_TOXIC, clean: int = FIT_CLEAN, most_chars: int = FIT_CHARS) -> DataFrame:
    """(fit_id, toxic, text): so many labelled texts of each class at most, none of them held out; which ones is a hash of the id."""
    usable = labels.where("toxic in (0, 1) and doc_id is not null").where(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    key = F.xxhash64("doc_id")
    picked = [usable.where(F.col("toxic") == c).orderBy(key, "doc_id").limit(n) for c, n in ((0, clean), (1, toxic))]
    ids = F.broadcast(picked[0].unionByName(picked[1]).select(F.col("doc_id").alias("fit_id"), "toxic"))
    texts = docs.select("doc_id", "text").where(F.length("text") <= most_chars).join(ids, F.col("doc_id") == F.col("fit_id"))
    return texts.groupBy("fit_id", "toxic").agg(F.min("text").alias("text"))


MODEL = "subs binary, weights binary, bias double, slope double, middle double, constant double"


def _fit_task(table: pa.Table) -> pa.Table:
    table = table.sort_by("fit_id")
    model = fit(table.column("text").to_pylist(), table.column("toxic").to_pylist())
    made = [(model.subs.astype(np.int64).tobytes(), model.values.astype(np.float64).tobytes(), model.bias, model.slope, model.middle, model.constant)]
    return pa.table([pa.array(column, kind) for column, kind in zip(zip(*made), (pa.binary(), pa.binary(), *[pa.float64()] * 4))], ["subs", "weights", "bias", "slope", "middle", "constant"])


def train(docs: DataFrame, labels: DataFrame, **bounds: int) -> Model:
    """The fit, in one task over the bounded training rows; the driver receives the folded weights."""
    found = training_rows(docs, labels, **bounds).groupBy().applyInArrow(_fit_task, MODEL).first()
    if found is None:
        return Model(np.zeros(0, np.int64), np.zeros(0), constant=0.0)
    return Model(np.frombuffer(found.subs, np.int64), np.frombuffer(found.weights, np.float64), found.bias, found.slope, found.middle, found.constant)


def scorer(model: Model):
    """Texts to probabilities."""
    tables = model.tables() if model.constant is None else {}

    def score(texts: Iterable[str | None]) -> np.ndarray:
        texts = list(texts)
        if model.constant is not None:
            return np.full(len(texts), model.constant)
        margins, part, held = [], [], 0
        for k, text in enumerate(texts):
            part.append(text)
            held += len(text or "")
            if held >= BATCH_CHARS or k == len(texts) - 1:
                margins.append(document_margins(coded(part), tables, model.bias))
                part, held = [], 0
        return model.probability(np.concatenate([*margins, np.zeros(0)]))

    return score


_SCORERS: dict[bytes, object] = {}


def score_column(model: Model):
    """A column function: text to probability."""
    ident = model.subs.tobytes() + model.values.tobytes() + repr((model.bias, model.slope, model.middle, model.constant)).encode()
    key = hashlib.sha256(ident).digest()

    @F.pandas_udf("double")
    def scored(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        shared.claim_worker("toxicity", _SCORERS.clear)
        if key not in _SCORERS:
            _SCORERS.clear()
            _SCORERS[key] = scorer(model)
        for part in parts:
            yield pd.Series(_SCORERS[key](part), dtype="float64")

    return scored


def reject(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` without the documents that score at or above ``threshold``."""
    shared.modest_batches(docs.sparkSession)
    scored = score_column(train(docs, labels))
    kept = shared.packed(docs, "text").withColumn("score", scored(F.col("text"))).where(F.col("score") < threshold)
    return shared.unpacked(kept, docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    shared.modest_batches(spark)
    docs, labels = shared.table(spark, sf_dir, "documents"), shared.table(spark, sf_dir, "labels")
    scored = score_column(train(docs, labels))
    return docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), scored(F.col("text")).alias("score")).withColumn("predicted", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).cast("int"))
