"""Toxicity: a bidirectional gated recurrent network with attention pooling over word and character inputs, in numpy.

A text's words are read in windows of WINDOW words, each STRIDE after the one before and the last one flush with the end, so
that every word is read and inner ones twice.  A word enters as its hashed embedding beside the largest values that the embeddings of
its character n-grams (of GRAMS bytes, word ends included) have.  Two gated recurrences run over the window, attention weighs their states, and a linear layer gives the window's
logit; a text's logit is that of its worst window.  Windows of toxic training texts are picked anew in each round, as the label
tells only that some window is toxic.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .labelled import remainder, training_texts
from .quality import score_texts, sigmoid_fit
from .textvec import ALNUM, fold_case, mix, span_hashes, word_spans

FOLDS, HELD_OUT = 3, 1
#: Rows that training reads at most.
MOST_TRAINING_ROWS = 4_000
THRESHOLD = 0.7
WINDOW, STRIDE = 24, 12
WORD_BITS, CHAR_BITS, WIDTH, HIDDEN, ATTENTION = 18, 18, 8, 8, 8
GRAMS = (3, 5, 7)
_BATCH = 4096
#: Steps that training makes at least.
LEAST_STEPS = 360


@dataclass
class Inputs:
    """Distinct words of some texts and, for every word of the texts, which of them it is."""

    word: np.ndarray
    chars: np.ndarray
    sizes: np.ndarray
    which: np.ndarray
    counts: np.ndarray
    hashes: np.ndarray

    @classmethod
    def of(cls, data: np.ndarray, offsets: np.ndarray) -> Inputs:
        data = fold_case(data)
        starts, ends, text = word_spans(data, offsets, ALNUM)
        counts = np.bincount(text, minlength=len(offsets) - 1)
        hashes, first, which = np.unique(span_hashes(data, starts, ends), return_index=True, return_inverse=True)
        s, sizes = starts[first], (ends - starts)[first]
        # the distinct words once more, each between two end marks: an n-gram of n bytes starts wherever it fits, or at the first mark
        wide = np.full(int(sizes.sum()) + 2 * len(s), 2, np.uint64)
        begin = np.cumsum(sizes + 2) - sizes - 2
        wide[_ragged(begin + 1, sizes)] = data[_ragged(s, sizes)]
        grams, owners = [], []
        for n in GRAMS:
            each = np.maximum(sizes + 3 - n, 1)
            at = _ragged(begin, each)
            h = np.full(len(at), n, np.uint64)
            for k in range(n):  # zeros follow a word that is too short
                h = h * np.uint64(0x100000001B3) + np.where(k < np.repeat(sizes + 2, each) - at + np.repeat(begin, each), wide[np.minimum(at + k, len(wide) - 1)], np.uint64(0))
            grams.append((mix(h) >> np.uint64(64 - CHAR_BITS)).astype(np.int32))
            owners.append(np.repeat(np.arange(len(s)), each))
        grams, owners = np.concatenate(grams), np.concatenate(owners)
        order = np.argsort(owners, kind="stable")
        return cls((hashes >> np.uint64(64 - WORD_BITS)).astype(np.int32), grams[order], np.bincount(owners, minlength=len(s)), which.astype(np.int32), counts, hashes)

    @classmethod
    def of_texts(cls, texts: list[str], at_once: int = 64) -> Inputs:
        """The same for a list, a few texts at a time."""
        parts = [cls.of(*_join(texts[k : k + at_once])) for k in range(0, len(texts), at_once)] or [cls.of(*_join([]))]
        hashes, first, where = np.unique(np.concatenate([p.hashes for p in parts]), return_index=True, return_inverse=True)
        sizes = np.concatenate([p.sizes for p in parts])
        begin = np.cumsum(sizes) - sizes
        chars = np.concatenate([p.chars for p in parts])[_ragged(begin[first], sizes[first])]
        shift = np.cumsum([0] + [len(p.hashes) for p in parts])
        which = np.concatenate([where[shift[k] + p.which] for k, p in enumerate(parts)]).astype(np.int32)
        return cls(np.concatenate([p.word for p in parts])[first], chars, sizes[first], which, np.concatenate([p.counts for p in parts]), hashes)

    def windows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(word numbers, mask, text number) of all windows; a text without words has one empty window."""
        heads = np.concatenate([[0], np.cumsum(self.counts)[:-1]]).astype(np.int64)
        spare = np.maximum(self.counts - WINDOW, 0)
        each = -(-spare // STRIDE) + 1
        text = np.repeat(np.arange(len(each)), each)
        start = np.minimum((np.arange(len(text)) - np.repeat(np.cumsum(each) - each, each)) * STRIDE, spare[text])
        place = start[:, None] + np.arange(WINDOW)
        mask = place < self.counts[text][:, None]
        if not len(self.which):
            return np.zeros_like(place), mask, text
        return self.which[np.where(mask, heads[text][:, None] + place, 0)], mask, text


def _ragged(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The numbers start, start + 1, ... of each run, one run after another."""
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - sizes), sizes)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Network:
    """The parameters, the forward pass and its gradient."""

    def __init__(self, seed: int = 11):
        rng = np.random.default_rng(seed)
        h, d = HIDDEN, 2 * WIDTH
        draw = lambda *shape, by: (rng.standard_normal(shape) * by).astype(np.float32)
        self.p = {
            "word": draw(1 << WORD_BITS, WIDTH, by=0.1), "char": draw(1 << CHAR_BITS, WIDTH, by=0.1),
            "into": draw(d, 6 * h, by=d**-0.5), "bias": np.zeros(6 * h, np.float32),
            "ahead": draw(h, 3 * h, by=h**-0.5), "back": draw(h, 3 * h, by=h**-0.5),
            "look": draw(2 * h, ATTENTION, by=(2 * h) ** -0.5), "look_bias": np.zeros(ATTENTION, np.float32), "gaze": draw(ATTENTION, by=ATTENTION**-0.5),
            "out": draw(2 * h, by=(2 * h) ** -0.5), "out_bias": np.zeros(1, np.float32),
        }
        self.slope, self.shift = 1.0, 0.0
        self.constant: float | None = None

    def embed(self, words: Inputs, picked: np.ndarray | None = None) -> tuple[np.ndarray, tuple]:
        """Inputs of the distinct words (all, or those ``picked``), one row each."""
        if picked is None:
            word, chars, sizes = words.word, words.chars, words.sizes
        else:
            begins = np.cumsum(words.sizes) - words.sizes
            word, sizes = words.word[picked], words.sizes[picked]
            chars = words.chars[_ragged(begins[picked], sizes)]
        if not len(word):
            return np.zeros((1, 2 * WIDTH), np.float32), (word, chars, sizes)
        most, begin = np.empty((len(word), WIDTH), np.float32), np.cumsum(sizes) - sizes
        for k in range(0, len(word), 1 << 14):
            last = min(k + (1 << 14), len(word)) - 1
            own = self.p["char"][chars[begin[k] : begin[last] + sizes[last]]]
            most[k : last + 1] = np.maximum.reduceat(own, begin[k : last + 1] - begin[k], axis=0)
        return np.concatenate([self.p["word"][word], most], axis=1), (word, chars, sizes)

    def _sweep(self, x: np.ndarray, which: np.ndarray, mask: np.ndarray, u: np.ndarray, order: range, keep: list | None) -> np.ndarray:
        n, h = len(which), HIDDEN
        state, out = np.zeros((n, h), np.float32), np.empty((WINDOW, n, h), np.float32)
        for t in order:
            g, hu = x[which[:, t]], state @ u
            gates = _sigmoid(g[:, : 2 * h] + hu[:, : 2 * h])
            z, r = gates[:, :h], gates[:, h:]
            new = np.tanh(g[:, 2 * h :] + r * hu[:, 2 * h :])
            m = mask[:, t, None]
            if keep is not None:
                keep.append((t, state, z, r, new, hu[:, 2 * h :], m))
            state = state + m * (1 - z) * (new - state)
            out[t] = state
        return out

    def forward(self, x: np.ndarray, which: np.ndarray, mask: np.ndarray, keep: dict | None = None) -> np.ndarray:
        """Logits of windows over the projected inputs ``x``."""
        h, p = HIDDEN, self.p
        mask = mask.astype(np.float32)
        steps: tuple = ([], []) if keep is not None else (None, None)
        a = self._sweep(x[:, : 3 * h], which, mask, p["ahead"], range(WINDOW), steps[0])
        b = self._sweep(x[:, 3 * h :], which, mask, p["back"], range(WINDOW - 1, -1, -1), steps[1])
        both = np.concatenate([a, b], axis=2)
        seen = np.tanh(both @ p["look"] + p["look_bias"])
        score = seen @ p["gaze"]
        weight = np.exp(score - score.max(axis=0)) * mask.T
        weight /= weight.sum(axis=0) + 1e-9
        pooled = np.einsum("tn,tnh->nh", weight, both)
        if keep is not None:
            keep |= {"steps": steps, "both": both, "seen": seen, "weight": weight, "pooled": pooled}
        return pooled @ p["out"] + p["out_bias"][0]

    def logits(self, words: Inputs) -> tuple[np.ndarray, np.ndarray]:
        """(logit, text number) of all windows of the texts."""
        x = self.embed(words)[0] @ self.p["into"] + self.p["bias"]
        which, mask, text = words.windows()
        parts = [self.forward(x, which[k : k + _BATCH], mask[k : k + _BATCH]) for k in range(0, len(text), _BATCH)]
        return np.concatenate(parts) if parts else np.zeros(0, np.float32), text

    def worst(self, words: Inputs) -> np.ndarray:
        logit, text = self.logits(words)
        if not len(text):
            return np.zeros(0)
        return np.maximum.reduceat(logit, np.flatnonzero(np.diff(text, prepend=-1))).astype(np.float64)

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(offsets) - 1, self.constant)
        return 1 / (1 + np.exp(-np.clip(self.slope * self.worst(Inputs.of(data, offsets)) + self.shift, -30, 30)))

    def gradient(self, words: Inputs, which: np.ndarray, mask: np.ndarray, target: np.ndarray, weight: np.ndarray, spared: np.random.Generator | None = None) -> dict:
        """Gradient of the weighted logistic loss; those of the two tables as (rows, values).

        With ``spared`` half of the distinct words enter by their characters alone.
        """
        h, p = HIDDEN, self.p
        picked, local = np.unique(which, return_inverse=True)
        local = local.reshape(which.shape)
        rows, (word, chars, sizes) = self.embed(words, picked)
        if spared is not None and len(word):
            stay = (spared.random(len(word)) < 0.5).astype(np.float32)
            rows[:, :WIDTH] *= stay[:, None]
        x, keep = rows @ p["into"] + p["bias"], {}
        logit = self.forward(x, local, mask, keep)
        dl = ((1 / (1 + np.exp(-logit)) - target) * weight).astype(np.float32)
        g = {"out": keep["pooled"].T @ dl, "out_bias": dl.sum(keepdims=True)}
        both, seen, a = keep["both"], keep["seen"], keep["weight"]
        d_pool = dl[:, None] * p["out"]
        d_both = a[:, :, None] * d_pool
        d_a = np.einsum("nh,tnh->tn", d_pool, both)
        d_score = a * (d_a - (a * d_a).sum(axis=0))
        g["gaze"] = np.einsum("tn,tna->a", d_score, seen)
        d_seen = d_score[:, :, None] * p["gaze"] * (1 - seen**2)
        g["look"], g["look_bias"] = np.einsum("tnh,tna->ha", both, d_seen), d_seen.sum(axis=(0, 1))
        d_both = d_both + d_seen @ p["look"].T
        dx = np.zeros_like(x)
        for name, steps, lo in (("ahead", keep["steps"][0], 0), ("back", keep["steps"][1], h)):
            u, du, d_state = p[name], np.zeros_like(p[name]), np.zeros((len(which), h), np.float32)
            for t, before, z, r, new, hun, m in reversed(steps):
                d_state = d_state + d_both[t, :, lo : lo + h]
                d = m * d_state
                dan = d * (1 - z) * (1 - new**2)
                daz, dar = d * (before - new) * z * (1 - z), dan * hun * r * (1 - r)
                dhu = np.concatenate([daz, dar, dan * r], axis=1)
                np.add.at(dx, (local[:, t], slice(3 * lo, 3 * lo + 3 * h)), np.concatenate([daz, dar, dan], axis=1))
                du += before.T @ dhu
                d_state = d_state - d * (1 - z) + dhu @ u.T
            g[name] = du
        g["into"], g["bias"] = rows.T @ dx, dx.sum(axis=0)
        d_rows = dx @ p["into"].T
        if len(word):
            g["word"] = (word, d_rows[:, :WIDTH] * (stay[:, None] if spared is not None else 1))
            most = p["char"][chars] == np.repeat(rows[:, WIDTH:], sizes, axis=0)
            g["char"] = (chars, np.repeat(d_rows[:, WIDTH:], sizes, axis=0) * most)
        return g


class _Adam:
    def __init__(self, p: dict, rate: float):
        self.p, self.rate, self.t = p, rate, 0
        self.m, self.v = ({k: np.zeros_like(x) for k, x in p.items()} for _ in range(2))

    def step(self, g: dict) -> None:
        """Moments of the tables move only for the rows that have a gradient."""
        self.t += 1
        fix = np.sqrt(1 - 0.999**self.t) / (1 - 0.9**self.t)
        for k, d in g.items():
            at = slice(None)
            if isinstance(d, tuple):
                at, back = np.unique(d[0], return_inverse=True)
                d = np.stack([np.bincount(back, d[1][:, j], len(at)) for j in range(d[1].shape[1])], axis=1).astype(np.float32)
            m = self.m[k][at] = 0.9 * self.m[k][at] + 0.1 * d
            v = self.v[k][at] = 0.999 * self.v[k][at] + 0.001 * d * d
            self.p[k][at] -= self.rate * fix * m / (np.sqrt(v) + 1e-8)


def _join(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    raw = [t.encode() for t in texts]
    return np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)


def train(texts: list[str], labels: np.ndarray, rounds: int = 12, seed: int = 11) -> Network:
    """Fit on texts with 0/1 labels; one text in five is kept for the curve from logit to probability.

    Classes weigh alike.  Few texts are gone through more often, until LEAST_STEPS steps are made.  With no texts the score is 0.5, with texts of one class only their smoothed share.
    """
    net, labels = Network(seed), np.asarray(labels, np.int64)
    if not len(labels) or labels.min() == labels.max():
        net.constant = float((labels.sum() + 1) / (len(labels) + 2))
        return net
    rng = np.random.default_rng(seed)
    fit_on = np.arange(len(labels)) % 5 != 0
    if labels[fit_on].min() == labels[fit_on].max() or labels[~fit_on].min() == labels[~fit_on].max():
        fit_on[:] = True
    own = labels[fit_on]
    words = Inputs.of_texts([t for t, k in zip(texts, fit_on, strict=True) if k])
    which, mask, text = words.windows()
    begin = np.flatnonzero(np.diff(text, prepend=-1))
    share = np.where(own > 0, 0.5 / own.mean(), 0.5 / (1 - own.mean()))
    adam = _Adam(net.p, 0.01)
    rounds = max(rounds, -(-LEAST_STEPS // max(1, (len(own) + int((own == 0).sum())) // 128)))
    for k in range(rounds):
        logit = net.logits(words)[0]
        # the likeliest window of each text under noise that fades, and for texts that aren't toxic one more at random
        top = _argmax_by(logit + rng.gumbel(size=len(logit)).astype(np.float32) * max(0.0, 1 - 3 * k / rounds), begin, text)
        some = begin + (rng.random(len(begin)) * np.diff(np.append(begin, len(text)))).astype(np.int64)
        picked = np.concatenate([top, some[own == 0]])
        for part in np.array_split(rng.permutation(picked), max(1, len(picked) // 128)):
            t = text[part]
            adam.rate = 0.01 * (1 - k / rounds) + 0.001
            adam.step(net.gradient(words, which[part], mask[part], own[t].astype(np.float32), (share[t] / len(part)).astype(np.float32), rng))
    held = ~fit_on if not fit_on.all() else fit_on
    worst = net.worst(Inputs.of_texts([t for t, k in zip(texts, held, strict=True) if k]))
    net.slope, net.shift = sigmoid_fit(worst, np.where(labels[held] > 0, 1.0, -1.0))
    return net


def _argmax_by(values: np.ndarray, begin: np.ndarray, group: np.ndarray) -> np.ndarray:
    order = np.lexsort((-values, group))
    return order[begin]


def fit_toxicity(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_TRAINING_ROWS) -> Network:
    """Train on the driver on at most ``most_rows`` labelled documents outside the held-out fold."""
    got = training_texts(docs, labels, "toxic", FOLDS, HELD_OUT, most_rows).toArrow().sort_by("doc_id")
    return train(got["text"].to_pylist(), got["label"].to_numpy())


def window_scores(net: Network, texts: list[str]) -> Iterator[list[float]]:
    """Scores of all windows of each text."""
    for t in texts:
        logit = net.logits(Inputs.of(*_join([t])))[0]
        yield (1 / (1 + np.exp(-np.clip(net.slope * logit.astype(float) + net.shift, -30, 30)))).tolist()


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted of every row; whole texts, null and empty ones as a text without words, a null id as
    held out by the empty text, repeated rows scored each; an empty table gives no rows."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scored = score_texts(docs, fit_toxicity(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    held = remainder(F.col("doc_id"), FOLDS) == HELD_OUT
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
