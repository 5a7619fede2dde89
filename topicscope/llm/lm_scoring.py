"""Scoring by a gated recurrent language model, trained here in numpy, beside an exact smoothed unigram base.

Counts: words of all training documents are counted exactly. The ``table`` most frequent ones go to all workers with
their counts; the others' counts are looked up by a join, so no table that grows with the corpus is ever broadcast.

Model: the words of that table (fewer where ``symbols`` says so), one symbol for all rarer words and one for the end are read and
predicted by a gated recurrent unit. Its output is factored: a softmax over classes, then one inside the class, whose biases start at the
training counts. Symbols come in order of frequency, and classes are cut where the square roots of their shares sum to equal parts, so
frequent words have small classes and a word costs far fewer than twice the square root of the symbols. Where there are many symbols, all but
the first one or two thousand are in classes of ``GROUPS`` groups of ``MEMBERS`` words, and their classes are factored again: a softmax over the groups,
then one inside the group, so such a word costs 80 logits inside its class and moves those alone. A rare word's probability is the rare symbol's times (c + 1) / (N' + V' + 1) among rare words, with
a share for any word never seen, so the model is a proper distribution over all texts.

Training: in each of ``rounds`` rounds every partition trains a copy of the weights on its share of the training documents
(each document in one round, whole) by truncated backpropagation: lanes of documents run in windows of ``span`` tokens, the state is
carried from window to window, gradients stop at the window; a step moves only the words read and the classes met in its window. What
the copies have changed is averaged by their tokens, piece by piece of the weights, so the driver receives one copy. Scoring carries the state through the whole document.

Defined results: null text is empty and has one token, its end; repeated rows are scored each; without training documents every
count is 0; an empty table gives no rows.
"""

from __future__ import annotations

import ctypes
import glob
import math
import os
from collections import Counter, deque
from collections.abc import Iterator
from copy import copy
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import crc_remainder, most_frequent, text_or_empty, written

END, RARE = 0, 1
#: Pieces in which the weights are averaged.
PIECES = 64
#: Tokens for which all classes are scored at a time.
TOGETHER = 512
#: Groups of a class of less frequent words, and words of a group; so many symbols have no such classes.
GROUPS, MEMBERS, PLAIN = 64, 16, 8192
#: Tokens and documents that are read ahead of the lanes.
AHEAD = 1_000_000, 8192
#: Logarithm of what a step leaves of a running mean square.
FADE = np.float32(math.log(0.99))
#: Updates until the full learning rate is reached, and updates that a partition's lanes are sized for.
WARM_UP, UPDATES = 40, 400


@dataclass
class Corpus:
    """What was counted: frequent words with their counts, and the totals."""

    frequent: dict[bytes, tuple[int, int]]  # word -> (symbol, count)
    documents: int
    tokens: int
    distinct: int
    rare_tokens: int
    rare_distinct: int
    starts: np.ndarray  # counts of the symbols


def class_bounds(share: np.ndarray) -> np.ndarray:
    """Where classes begin, and the end: the sums of the symbols' square-rooted shares are about equal, and there are about as many classes as
    a symbol's class has members on average.

    >>> class_bounds(np.full(64, 1 / 64)).tolist()
    [0, 8, 16, 24, 32, 40, 48, 56, 64]
    """
    root = np.cumsum(np.sqrt(share))
    classes = max(1, round(float(root[-1])))
    cuts = np.searchsorted(root, root[-1] * np.arange(1, classes) / classes - 1e-9) + 1
    return np.unique(np.r_[0, cuts, len(share)])


class ByClass:
    """A gradient of the symbols' output weights, as two factors for each class that was met: (members, tokens) and (hidden, tokens).

    Most classes are met by few tokens, so the factors are smaller than what they make, which is needed for one class at a time only.
    """

    def __init__(self, bounds: np.ndarray, like: np.ndarray) -> None:
        self.bounds, self.parts = bounds, {}
        self.squares = np.zeros(len(like), like.dtype)  # of the rows

    def add(self, low: int, high: int, inner: np.ndarray, states: np.ndarray) -> None:
        made = inner @ (states.T @ states) if inner.shape[1] < len(states) else inner @ states.T
        np.einsum("ij,ij->i", made, inner if inner.shape[1] < len(states) else made, out=self.squares[low:high])
        self.parts[low] = (high, inner, states)

    def take(self, w: np.ndarray, by: np.ndarray) -> None:
        """Takes the gradient, each row times its number, off the weights."""
        for low, (high, inner, states) in self.parts.items():
            inner *= by[low:high, None]
            w[low:high] -= inner @ states.T

    def __getitem__(self, spot: tuple[int, int]) -> float:
        low = int(self.bounds[np.searchsorted(self.bounds, spot[0], side="right") - 1])
        return float(self.parts[low][1][spot[0] - low] @ self.parts[low][2][spot[1]]) if low in self.parts else 0.0


class ByRow:
    """A gradient of the symbols' input weights, for the rows that were read (ascending)."""

    def __init__(self, rows: np.ndarray, values: np.ndarray) -> None:
        self.rows, self.values = rows, values

    def __getitem__(self, spot: tuple[int, int]) -> float:
        at = int(np.searchsorted(self.rows, spot[0]))
        return float(self.values[at, spot[1]]) if at < len(self.rows) and self.rows[at] == spot[0] else 0.0


class ByGroup:
    """A gradient of weights (group, member, hidden) and their biases (group, member), by how many tokens a group has met.

    A part has its groups, the factors (group, token, member) and (group, token, hidden), and the weights as they were. Where tokens are many the
    first factor is replaced by the product, and there is no second.
    """

    def __init__(self) -> None:
        self.parts: list[tuple[np.ndarray, np.ndarray, np.ndarray | None, np.ndarray]] = []
        self.bias: list[np.ndarray] = []
        self.squares: list[np.ndarray] = []  # of the rows of the weights' gradient

    def add(self, groups: np.ndarray, inner: np.ndarray, states: np.ndarray, weights: np.ndarray) -> None:
        most = inner.shape[1]
        if most == 1:
            self.bias.append(inner[:, 0])
            self.squares.append(inner[:, 0] ** 2 * np.einsum("gth,gth->g", states, states)[:, None])
        else:
            self.bias.append((np.ones((1, most), inner.dtype) @ inner)[:, 0])
            made = inner.transpose(0, 2, 1) @ states
            self.squares.append(np.einsum("gmh,gmh->gm", made, made))
            inner, states = made, None
        self.parts.append((groups, inner, states, weights))

    def take(self, w: np.ndarray, at: int, by: np.ndarray) -> None:
        """Takes a part's gradient, each row times its number, off the weights."""
        groups, inner, states, was = self.parts[at]
        if states is None:
            inner *= by[:, :, None]
            was -= inner
        else:
            was -= np.einsum("gm,gh->gmh", inner[:, 0] * by, states[:, 0])
        w[groups] = was


class Network:
    """Weights by name, all float32; the symbols' classes are the runs between ``bounds``."""

    def __init__(self, counts: np.ndarray, hidden: int, seed: int = 1) -> None:
        rng, v = np.random.default_rng(seed), len(counts)
        share = (counts + 0.5) / (counts + 0.5).sum()
        one = GROUPS * MEMBERS
        self.plain = v if v <= PLAIN else one + v % one  # symbols whose classes have no groups
        self.bounds = np.r_[class_bounds(share[: self.plain]), np.arange(self.plain + one, v + 1, one)].astype(np.int64)
        self.plain_classes = int(np.searchsorted(self.bounds, self.plain))
        self.class_of = np.repeat(np.arange(len(self.bounds) - 1), np.diff(self.bounds))
        by_class = np.add.reduceat(share, self.bounds[:-1])
        make = lambda *shape, scale=0.1: (rng.standard_normal(shape) * scale).astype(np.float32)
        self.hidden, self.scratch = hidden, {}
        self.w = {
            "in": make(v, 3 * hidden), "gates": make(hidden, 2 * hidden, scale=0.2), "new": make(hidden, hidden, scale=0.2), "bias": np.zeros(3 * hidden, np.float32),
            "class": make(len(by_class), hidden), "class_bias": np.log(by_class).astype(np.float32), "word": make(self.plain, hidden), "word_bias": np.log(share / by_class[self.class_of]).astype(np.float32)[: self.plain],
        }
        if v > self.plain:
            by_word = share[self.plain :].reshape(-1, MEMBERS)
            by_group = by_word.sum(axis=1)
            self.w |= {
                "group": make(len(by_group) // GROUPS, GROUPS, hidden), "group_bias": np.log(by_group.reshape(-1, GROUPS) / by_class[self.plain_classes :, None]).astype(np.float32),
                "member": make(len(by_group), MEMBERS, hidden), "member_bias": np.log(by_word / by_group[:, None]).astype(np.float32),
            }
        self.w["bias"][:hidden] = -1.0

    def __getstate__(self) -> dict:
        """On the way to the workers numbers have 16 bits."""
        return self.__dict__ | {"scratch": {}, "w": {k: w.astype(np.float16) for k, w in self.w.items()}}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self.w = {k: w.astype(np.float32) for k, w in self.w.items()}

    def room(self, name: str) -> np.ndarray:
        """An array for a gradient, kept from window to window; only rows that the window has met are written and meant."""
        w = self.w[name]
        if name not in self.scratch or self.scratch[name].dtype != w.dtype:
            self.scratch[name] = np.zeros(w.shape, w.dtype)
        return self.scratch[name]

    def kept(self, name: str, *shape: int) -> np.ndarray:
        """An array of any content, in memory that is kept from window to window, as the system hands out new memory slowly."""
        need, dtype = math.prod(shape), self.w["bias"].dtype
        if name not in self.scratch or self.scratch[name].size < need or self.scratch[name].dtype != dtype:
            self.scratch[name] = np.empty(need, dtype)
        return self.scratch[name][:need].reshape(shape)

    def inputs(self, x: np.ndarray | slice) -> np.ndarray:
        """What symbols put into gates and new state: for the gates negated, as 1 / (1 + exp(.)) takes them."""
        into = self.w["in"][x] + self.w["bias"]
        into[..., : 2 * self.hidden] *= -1
        return into

    def forward(self, x: np.ndarray, fresh: np.ndarray, state: np.ndarray, inputs: np.ndarray | None = None) -> tuple:
        """States (span, hidden, lanes) of a window; ``fresh`` marks first tokens, whose state starts at zero.

        Arrays keep the lanes last, so that a step works on contiguous rows and in place. Returns the states, what ``backward``
        needs, and the last state (hidden, lanes). ``inputs``: those of all symbols, where they are kept from window to window.
        """
        w, n = self.w, self.hidden
        rows = np.take(w["in"] if inputs is None else inputs, x, axis=0, out=self.kept("rows", *x.shape, 3 * n), mode="clip")
        into = self.kept("into", len(x), 3 * n, x.shape[1])
        if inputs is None:
            rows += w["bias"]
            np.negative(rows[:, :, : 2 * n], out=rows[:, :, : 2 * n])
        into[:] = rows.transpose(0, 2, 1)
        out, before, reset = (self.kept(k, len(x), n, x.shape[1]) for k in ("states", "before", "reset"))
        gate_w, new_w = -w["gates"].T, w["new"].T
        starts = fresh.any(axis=1)
        h, pre_gates, pre_new = state, np.empty_like(into[0, : 2 * n]), np.empty_like(into[0, :n])
        for t in range(len(x)):
            if starts[t]:
                h = np.multiply(h, ~fresh[t], out=before[t])
            gates, c, rh, s = into[t, : 2 * n], into[t, 2 * n :], reset[t], out[t]
            gates += np.matmul(gate_w, h, out=pre_gates)
            _sigmoid(gates)
            np.multiply(gates[n:], h, out=rh)
            c += np.matmul(new_w, rh, out=pre_new)
            np.tanh(c, out=c)
            np.subtract(c, h, out=s)
            s *= gates[:n]
            s += h
            h = s
        same = np.flatnonzero(~starts)  # elsewhere the state before a step is the one after the last
        before[same[same > 0]] = out[same[same > 0] - 1]
        if len(x) and not starts[0]:
            before[0] = state
        return out, (into, before, reset, starts), h.copy()

    def output(self, states: np.ndarray, y: np.ndarray, gradient: np.ndarray | None = None) -> tuple:
        """Natural log probability of each symbol after its state (hidden, tokens); with ``gradient`` (each token's weight) the gradients instead.

        Classes are scored for ``TOGETHER`` tokens at a time, as many as a core's own cache holds.
        """
        w = self.w
        order = np.argsort(y.astype(np.uint16) if len(self.class_of) <= 1 << 16 else y.astype(np.uint32), kind="stable")  # by class as well; short keys are sorted by digits
        ones = np.ones(len(y), states.dtype)
        with_one = self.kept("sorted", self.hidden + 1, len(y))  # the last row meets the biases
        states, y = np.take(states, order, axis=1, out=with_one[:-1], mode="clip"), y[order]
        with_one[-1] = 1
        class_w, word_w = (np.concatenate([w[k], w[k + "_bias"][:, None]], axis=1) for k in ("class", "word"))
        k = self.class_of[y]
        bounds = self.bounds.tolist()
        cuts = np.searchsorted(y, self.bounds).tolist()
        at = np.arange(len(y))
        score = np.empty(len(y), states.dtype) if gradient is None else None
        grads, back = None, None
        if gradient is not None:
            gradient = gradient[order]
            back = np.empty(states.shape, states.dtype)
            grads = {"class": np.zeros_like(w["class"]), "class_bias": np.zeros_like(w["class_bias"]), "word": ByClass(self.bounds, w["word"]), "word_bias": self.room("word_bias")}
            grads["word_bias"][:] = 0
        for a in range(0, len(y), TOGETHER):
            b = min(a + TOGETHER, len(y))
            s = states[:, a:b]
            own, logits, total = _softmax(class_w, with_one[:, a:b], k[a:b], at[: b - a])
            if grads is None:
                score[a:b] = own - np.log(total)
                continue
            logits *= gradient[a:b] / total
            logits[k[a:b], at[: b - a]] -= gradient[a:b]
            np.matmul(w["class"].T, logits, out=back[:, a:b])
            grads["class"] += logits @ s.T
            grads["class_bias"] += logits @ ones[: b - a]
        for c in range(self.plain_classes):
            a, b = cuts[c], cuts[c + 1]
            if a == b:
                continue
            low, high = bounds[c], bounds[c + 1]
            s, cell, word = states[:, a:b], y[a:b] - low, w["word"][low:high]
            own, inner, total = _softmax(word_w[low:high], with_one[:, a:b], cell, at[: b - a])
            if grads is None:
                score[a:b] += own - np.log(total)
            else:
                inner *= gradient[a:b] / total
                inner[cell, at[: b - a]] -= gradient[a:b]
                back[:, a:b] += word.T @ inner
                np.matmul(inner, ones[: b - a], out=grads["word_bias"][low:high])
                grads["word"].add(low, high, inner, s)
        if "group" in w:
            a = cuts[self.plain_classes]
            word = y[a:] - self.plain
            own_states = np.ascontiguousarray(states[:, a:].T)
            for name, which, cell in (("group", word // (GROUPS * MEMBERS), word // MEMBERS % GROUPS), ("member", word // MEMBERS, word % MEMBERS)):
                part = _by_group(w[name], w[name + "_bias"], which, cell, own_states, None if grads is None else gradient[a:])
                if grads is None:
                    score[a:] += part
                else:
                    grads[name] = part[0]
                    back[:, a:] += part[1].T
        place = np.empty(len(y), np.int64)
        place[order] = at
        return (score[place], None, None) if grads is None else (None, grads, back[:, place])

    def backward(self, x: np.ndarray, fresh: np.ndarray, saved: tuple, back: np.ndarray, grads: dict) -> None:
        """Gradients of the recurrent part, through one window; sums over steps are made at the end, at once."""
        w, n = self.w, self.hidden
        into, before, reset, starts = saved
        z, r, c = into[:, :n], into[:, n : 2 * n], into[:, 2 * n :]
        shut, to_new, to_z, to_r = (self.kept(k, *before.shape) for k in ("shut", "to new", "to z", "to r"))
        np.subtract(1, z, out=shut)
        np.multiply(c, c, out=to_new)
        np.subtract(1, to_new, out=to_new)
        to_new *= z
        np.subtract(c, before, out=to_z)
        to_z *= z
        to_z *= shut
        np.subtract(1, r, out=to_r)
        to_r *= r
        to_r *= before
        made = self.kept("made", *into.shape)
        dh, new_part, gate_part = np.zeros_like(before[0]), np.empty_like(before[0]), np.empty_like(before[0])
        for t in range(len(x) - 1, -1, -1):
            dh += back[t]
            dc = np.multiply(dh, to_new[t], out=made[t, 2 * n :])
            np.matmul(w["new"], dc, out=new_part)
            np.multiply(dh, to_z[t], out=made[t, :n])
            np.multiply(new_part, to_r[t], out=made[t, n : 2 * n])
            new_part *= r[t]
            dh *= shut[t]
            dh += new_part
            dh += np.matmul(w["gates"], made[t, : 2 * n], out=gate_part)
            if starts[t]:
                dh *= ~fresh[t]
        rows = self.kept("rows", x.size, 3 * n)
        rows.reshape(*x.shape, 3 * n)[:] = made.transpose(0, 2, 1)
        grads["gates"] = flat_states(before) @ rows[:, : 2 * n]
        grads["new"] = flat_states(reset) @ rows[:, 2 * n :]
        grads["bias"] = np.ones(x.size, rows.dtype) @ rows
        flat = x.ravel().astype(np.uint16 if len(w["in"]) <= 1 << 16 else np.uint32)  # short keys are sorted by digits
        order = np.argsort(flat, kind="stable")
        met, first = np.unique(flat[order], return_index=True)
        grads["in"] = ByRow(met.astype(np.int64), _sums_of_runs(np.take(rows, order, axis=0, out=self.kept("by symbol", *rows.shape), mode="clip"), first))


def _sums_of_runs(rows: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of the runs of rows that begin at ``first``: in short runs rows of the same place are added at once, long runs are products with ones.

    >>> _sums_of_runs(np.arange(24.0).reshape(12, 2), np.array([0, 1, 11])).tolist()
    [[0.0, 1.0], [110.0, 120.0], [22.0, 23.0]]
    """
    out, lengths = rows[first], np.diff(first, append=len(rows))
    short, k = np.flatnonzero((lengths > 1) & (lengths <= 8)), 1
    while len(short):
        out[short] += rows[first[short] + k]
        k += 1
        short = short[lengths[short] > k]
    for i in np.flatnonzero(lengths > 8).tolist():
        out[i] = np.ones(lengths[i], rows.dtype) @ rows[first[i] : first[i] + lengths[i]]
    return out


def _by_group(w: np.ndarray, bias: np.ndarray, group: np.ndarray, cell: np.ndarray, states: np.ndarray, gradient: np.ndarray | None) -> np.ndarray | tuple[ByGroup, np.ndarray]:
    """Log probabilities of the tokens' cells inside their groups (ascending); with ``gradient`` the gradient, and what states (token, hidden) get back.

    Groups of 1, of up to 4, of up to 16 tokens and so on have that many places each, so that all of them are multiplied by one call.
    """
    begin = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])[: len(group)]
    count = np.diff(np.r_[begin, len(group)])
    grads, back = ByGroup(), np.empty(states.shape, states.dtype) if gradient is not None else None
    score = np.empty(len(group), states.dtype) if gradient is None else None
    most, last = 1, 0
    while last < count.max(initial=0):
        these = np.flatnonzero((count > last) & (count <= most))
        if len(these):
            of = group[begin[these]]
            slot = np.minimum(np.arange(most), count[these, None] - 1)  # what is left of a group's places repeats its last token and counts as nothing
            token = begin[these, None] + slot
            x, weights = states[token], w[of]
            logits = x @ weights.transpose(0, 2, 1)
            logits += bias[of][:, None, :]
            flat, spot = logits.reshape(-1), np.arange(0, logits.size, w.shape[1]) + cell[token].ravel()
            if not flat.max() < 80:
                np.minimum(flat, 80, out=flat)
            own = flat[spot]
            np.exp(flat, out=flat)
            total = flat.reshape(-1, w.shape[1]) @ np.ones(w.shape[1], w.dtype)
            if gradient is None:
                score[token] = (own - np.log(total)).reshape(token.shape)
            else:
                flat[spot] -= total
                real = np.arange(most) < count[these, None]
                logits *= (gradient[token] * real / total.reshape(token.shape))[:, :, None]
                back[token[real]] = (logits @ weights)[real]
                grads.add(of, logits, x, weights)
        most, last = most * 4, most
    return score if gradient is None else (grads, back)


def flat_states(states: np.ndarray) -> np.ndarray:
    """(span, hidden, lanes) as (hidden, span * lanes)."""
    return states.transpose(1, 0, 2).reshape(states.shape[1], -1)


def _sigmoid(x: np.ndarray) -> None:
    """1 / (1 + exp(x)) in place; where the exponential has no room the result is 0."""
    np.exp(x, out=x)
    x += 1
    np.reciprocal(x, out=x)


def _softmax(w: np.ndarray, states: np.ndarray, row: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The chosen logits, exponentials of all, and their sums; the last column of ``w`` are biases, the last row of ``states`` is 1. Logits beyond
    what a float's exponential can hold are 80.

    Sums are products with ones, which the matrix library makes several times faster than a sum along a short axis.
    """
    logits = w @ states
    own = logits[row, at]
    np.exp(logits, out=logits)
    total = np.ones(len(w), w.dtype) @ logits
    if not total.max() < 1e38:
        logits = np.minimum(w @ states, 80)
        own = logits[row, at]
        np.exp(logits, out=logits)
        total = logits.sum(axis=0)
    return own, logits, total


def in_time(documents: Iterator[tuple[int, np.ndarray]], lanes: int) -> Iterator[tuple[int, np.ndarray]]:
    """All documents, as they come, but at the end a long one before it would run on beside empty lanes: when it is longer than a lane's share of what is left.

    >>> [len(d) for _, d in in_time(iter([(0, np.zeros(n)) for n in (3, 2, 2, 9, 1)]), 2)]
    [9, 3, 2, 2, 1]
    """
    waiting, left = deque(), 0
    for d in documents:
        waiting.append(d)
        left += len(d[1])
        while left > AHEAD[0] or len(waiting) > AHEAD[1]:
            d = waiting.popleft()
            left -= len(d[1])
            yield d
    rest = dict(enumerate(waiting))
    for longest in sorted(rest, key=lambda i: -len(rest[i][1])):
        while longest in rest:
            i = longest if len(rest[longest][1]) * lanes >= left else next(iter(rest))
            d = rest.pop(i)
            left -= len(d[1])
            yield d


class Lanes:
    """Documents run side by side: a lane takes the next document when its own ends."""

    def __init__(self, lanes: int, span: int, hidden: int) -> None:
        self.size, self.span = lanes, span
        self.queue: list[list] = []  # per lane: rows (before, symbol, number, first) and the place reached
        self.state = np.zeros((hidden, 0), np.float32)

    @staticmethod
    def document(number: int, symbols: np.ndarray) -> np.ndarray:
        rows = np.zeros((4, len(symbols)), np.int32)
        rows[0, 0], rows[0, 1:], rows[1], rows[2], rows[3, 0] = END, symbols[:-1], symbols, number, 1
        return rows

    def windows(self, documents: Iterator[tuple[int, np.ndarray]]) -> Iterator[np.ndarray]:
        """Arrays of 4 x span x lanes as in ``document``; number -1 marks padding. The caller puts ``state`` on."""
        span, more, documents = self.span, True, in_time(documents, self.size)
        while True:
            for lane in self.queue:
                while more and lane[0].shape[1] - lane[1] < span:
                    d = next(documents, None)
                    if d is None:
                        more = False
                    else:
                        lane[0], lane[1] = np.concatenate([lane[0][:, lane[1] :], self.document(*d)], axis=1), 0
            keep = [i for i, lane in enumerate(self.queue) if lane[0].shape[1] > lane[1]]
            self.queue = [self.queue[i] for i in keep]
            while more and len(self.queue) < self.size:
                d = next(documents, None)
                if d is None:
                    more = False
                else:
                    self.queue.append([self.document(*d), 0])
            if not self.queue:
                return
            self.state = np.concatenate([self.state[:, keep], np.zeros((len(self.state), len(self.queue) - len(keep)), np.float32)], axis=1)
            out = np.zeros((len(self.queue), 4, span), np.int32)
            out[:, 2] = -1
            for i, lane in enumerate(self.queue):
                part = lane[0][:, lane[1] : lane[1] + span]
                out[i, :, : part.shape[1]] = part
                lane[1] += span
            yield np.ascontiguousarray(out.transpose(1, 2, 0))


def one_thread() -> None:
    """Lets the matrix library that numpy brings use one thread in this worker, where it can be told so.

    Tasks already fill the cores; for products as small as these, more threads wait for each other most of the time.
    """
    for path in glob.glob(os.path.join(os.path.dirname(np.__file__), "..", "numpy.libs", "*openblas*")):
        library = ctypes.CDLL(path)
        for name in ("scipy_openblas_set_num_threads64_", "scipy_openblas_set_num_threads", "openblas_set_num_threads64_", "openblas_set_num_threads"):
            tell = getattr(library, name, None)
            if tell is not None:
                tell(ctypes.c_int(1))
                break


class Trainer:
    """Adam over windows of lanes; the gradient is the mean over the window's tokens, its norm at most 1.

    Of what is kept by symbol (``SPARSE``), a step reads and moves only the rows that the window has met, each by its gradient over the
    root of its own running mean square (one number a row, corrected for how often the row was met).
    """

    SPARSE = ("in", "word", "word_bias", "group", "group_bias", "member", "member_bias")

    def __init__(self, net: Network, rate: float) -> None:
        self.net, self.rate, self.step = net, rate, 0
        self.m, self.v = ({k: np.zeros(w.shape, w.dtype) for k, w in net.w.items() if k not in self.SPARSE} for _ in range(2))
        self.square = {k: np.zeros(net.w[k].shape[: 2 if k.startswith(("group", "member")) else 1], net.w[k].dtype) for k in self.SPARSE if k in net.w}  # by symbol
        self.times = {k: np.zeros(len(net.w[k]), net.w[k].dtype) for k in self.square}

    def run(self, documents: Iterator[tuple[int, np.ndarray]], lanes: int, span: int) -> int:
        np.seterr(over="ignore")
        one_thread()
        net, tokens = self.net, 0
        track = Lanes(lanes, span, net.hidden)
        for x, y, number, first in track.windows(documents):
            fresh = first > 0
            states, saved, track.state = net.forward(x, fresh, track.state)
            use = (number.ravel() >= 0).astype(np.float32)
            n = int(use.sum())
            _, grads, back = net.output(flat_states(states), y.ravel(), use / max(n, 1))
            net.backward(x, fresh, saved, back.reshape(net.hidden, *x.shape).transpose(1, 0, 2), grads)
            classes = np.bincount(net.class_of[y.ravel()], minlength=len(net.bounds) - 1) > 0
            self.update(grads, n / (lanes * span), classes[net.class_of[: net.plain]].astype(np.float32))
            tokens += n
        return tokens

    def update(self, grads: dict, share: float, met: np.ndarray) -> None:
        """``share``: how full the window was; when few lanes are left, steps are as much smaller.
        ``met``: 1 for symbols of a class that the window has met, whose rows of ``word`` have one; the others' are 0."""
        self.step += 1
        groups = {k: g for k, g in grads.items() if isinstance(g, ByGroup)}
        read = grads["in"].rows
        parts = {k: g.values if k == "in" else g for k, g in grads.items() if k not in groups}
        squares = {k: np.maximum(g.squares, 0) if k == "word" else np.einsum("ij,ij->i", g, g) if g.ndim > 1 else g * g for k, g in parts.items() if k in self.SPARSE}
        norm = sum(float(squares[k].sum()) if k in squares else float(g.ravel() @ g.ravel()) for k, g in parts.items())
        norm += sum(float(q.sum()) + float(b.ravel() @ b.ravel()) for g in groups.values() for q, b in zip(g.squares, g.bias, strict=True))
        clip = min(1.0, 1.0 / max(math.sqrt(norm), 1e-12))
        rate = self.rate * share * min(1.0, self.step / WARM_UP)
        for k, g in groups.items():
            for i, (q, bias) in enumerate(zip(g.squares, g.bias, strict=True)):
                at = g.parts[i][0]
                self.times[k][at] += 1
                full = np.maximum(1 - np.exp(self.times[k][at] * FADE), 0.01)[:, None]
                both = []
                for name, part, share_of in ((k, q, 0.01 * clip * clip / self.net.hidden), (k + "_bias", bias * bias, 0.01 * clip * clip)):
                    part *= share_of
                    part += self.square[name][at] * 0.99
                    self.square[name][at] = part
                    both.append(rate * clip / (np.sqrt(part / full) + 1e-6))
                g.take(self.net.w[k], i, both[0])
                self.net.w[k + "_bias"][at] -= both[1] * bias
        for k, g in parts.items():
            if k in squares:
                at, q, w = read if k == "in" else slice(None), squares[k], self.net.w[k]
                q *= 0.01 * clip * clip / (w.shape[1] if w.ndim > 1 else 1)
                self.times[k][at] += 1 if k == "in" else met
                q += self.square[k][at] * (0.99 if k == "in" else 1 - 0.01 * met)
                self.square[k][at] = q
                by = rate * clip / (np.sqrt(q / np.maximum(1 - np.exp(self.times[k][at] * FADE), 0.01)) + 1e-6)
                if k == "word":
                    g.take(w, by)
                    continue
                g *= by[:, None] if g.ndim > 1 else by
                self.net.w[k][at] -= g
                continue
            g *= clip
            m, v = self.m[k], self.v[k]
            m *= 0.9
            m += 0.1 * g
            g *= g
            v *= 0.99
            v += 0.01 * g
            np.sqrt(v, out=g)
            g += 1e-6
            np.divide(m, g, out=g)
            g *= rate * math.sqrt(1 - 0.99**self.step) / (1 - 0.9**self.step)
            self.net.w[k] -= g


def words_of(text: bytes) -> list[bytes]:
    """Words with A-Z lower-cased and nothing else.

    >>> words_of("A\u00c9 b".encode()) == ["a\u00c9".encode(), b"b"]
    True
    """
    return text.lower().split()


def _symbols(words: list[bytes], named: dict[bytes, int]) -> np.ndarray:
    return np.append(np.fromiter(map(named.get, words, repeat(RARE)), np.int64, len(words)), END)


def _word_counts(batches: Iterator[pa.RecordBatch], most: int = 200_000) -> Iterator[pa.RecordBatch]:
    """Words with counts, summed over as many texts as give ``most`` different words."""
    seen: Counter[bytes] = Counter()
    for batch in batches:
        for text in batch.column(0):
            seen.update(words_of(text.as_py()))
            if len(seen) >= most:
                yield _counted(seen)
                seen.clear()
    yield _counted(seen)


def _counted(seen: Counter[bytes]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], ["word", "c"])


def count_words(docs: DataFrame) -> DataFrame:
    """word (bytes), c over the words of ``docs`` (without ends), written to the shared folder."""
    words = docs.select(text_or_empty().cast("binary").alias("text")).mapInArrow(_word_counts, "word binary, c long")
    return written(words.groupBy("word").agg(F.sum("c").alias("c")), "words")


def corpus_of(docs: DataFrame, symbols: int | None, table: int) -> tuple[Corpus, DataFrame]:
    counts = count_words(docs)
    n, v = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    ends = docs.count()
    top = sorted(((bytes(r["word"]), r["c"]) for r in most_frequent(counts, "c", table).collect()), key=lambda x: (-x[1], x[0]))
    symbols = symbols or len(top) + 2
    frequent = {w: (i + 2 if i + 2 < symbols else RARE, c) for i, (w, c) in enumerate(top)}
    named = sum(c for s, c in frequent.values() if s != RARE)
    starts = np.zeros(symbols)
    for s, c in frequent.values():
        if s != RARE:
            starts[s] = c
    starts[END], starts[RARE] = ends, n - named
    return Corpus(frequent, ends, n + ends, v + (ends > 0), n - named, v - sum(s != RARE for s, _ in frequent.values()), starts), counts


def _mean_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """piece, n, w: for each piece that this task gets, its changes' mean by tokens, in the memory of one piece each."""
    totals: dict[int, list] = {}
    for batch in batches:
        for piece, n, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            part = np.frombuffer(data.as_py(), np.float16).astype(np.float64) * n
            if piece in totals:
                totals[piece][0] += n
                totals[piece][1] += part
            else:
                totals[piece] = [n, part]
    for piece, (n, total) in totals.items():
        yield pa.RecordBatch.from_arrays([pa.array([piece], pa.int32()), pa.array([n], pa.int64()), pa.array([(total / n).astype(np.float32).tobytes()], pa.binary())], ["piece", "n", "w"])


def train(docs: DataFrame, corpus: Corpus, hidden: int = 32, rounds: int = 2, span: int = 32, lanes: tuple[int, int] = (8, 128), rate: float = 0.01) -> Network:
    """``docs``: doc_id and text of the training documents. ``lanes``: fewest and most; a partition's tokens make some ``UPDATES`` updates a round between these."""
    net = Network(corpus.starts, hidden)
    cuts = np.linspace(0, sum(w.size for w in net.w.values()), PIECES + 1).astype(np.int64).tolist()
    spark = docs.sparkSession
    words = spark.sparkContext.broadcast({w: s for w, (s, _) in corpus.frequent.items() if s != RARE})
    share = F.pmod(F.xxhash64("doc_id", text_or_empty()), F.lit(rounds))
    side_by_side = max(lanes[0], min(lanes[1], corpus.tokens // (UPDATES * span * rounds * max(1, docs.rdd.getNumPartitions()))))
    for k in range(rounds):
        sent = spark.sparkContext.broadcast(net)

        def trained(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            own, named = sent.value, words.value
            own_net = copy(own)
            own_net.w, own_net.scratch = {k: v.copy() for k, v in own.w.items()}, {}
            texts = ((0, _symbols(words_of(t.as_py()), named)) for batch in batches for t in batch.column(0))
            tokens = Trainer(own_net, rate).run(texts, side_by_side, span)
            if tokens:
                change = np.concatenate([(own_net.w[k] - own.w[k]).ravel() for k in own_net.w]).astype(np.float16)
                for i in range(PIECES):
                    yield pa.RecordBatch.from_arrays([pa.array([i], pa.int32()), pa.array([tokens], pa.int64()), pa.array([change[cuts[i] : cuts[i + 1]].tobytes()], pa.binary())], ["piece", "n", "w"])

        copies = docs.where(share == k).select(text_or_empty().cast("binary").alias("text")).mapInArrow(trained, "piece int, n long, w binary")
        means = copies.repartition(PIECES, "piece").mapInArrow(_mean_of, "piece int, n long, w binary").collect()  # one copy of the weights
        sent.destroy()  # nor do its files stay with the executors
        if means:
            change, at = np.concatenate([np.frombuffer(r["w"], np.float32) for r in sorted(means, key=lambda r: r["piece"])]), 0
            for name, w in list(net.w.items()):
                net.w[name] = w + change[at : at + w.size].reshape(w.shape)
                at += w.size
    return net


PARTS = "doc_id long, held_out boolean, n_tokens long, known long, base double, model double, rest array<binary>"


def scored(docs: DataFrame, corpus: Corpus, net: Network, span: int = 32, lanes: int = 512) -> DataFrame:
    """``docs``: doc_id, held_out, text. What is known without the rare words' counts, and the rare words."""
    places = {w: i for i, w in enumerate(corpus.frequent)}
    symbol_of = np.array([s for s, _ in corpus.frequent.values()] + [RARE], np.int64)
    logs = np.array([math.log10(c + 1) for _, c in corpus.frequent.values()] + [0.0])
    words, sent = docs.sparkSession.sparkContext.broadcast((places, symbol_of, logs)), docs.sparkSession.sparkContext.broadcast(net)
    end_count, rare_total = corpus.documents, math.log10(corpus.rare_tokens + corpus.rare_distinct + 1)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (at_of, symbol, log_of), own = words.value, sent.value
        open_: dict[int, list] = {}
        sums: dict[int, float] = {}
        out: list[tuple] = []

        def documents() -> Iterator[tuple[int, np.ndarray]]:
            number, get = 0, at_of.get
            for batch in batches:
                for doc_id, held, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                    tokens = words_of(text.as_py())
                    at = np.fromiter(map(get, tokens, repeat(-1)), np.int64, len(tokens))  # -1: the last entry, a rare word without a known count
                    s, lc = symbol[at], log_of[at]
                    rest = [tokens[i] for i in np.flatnonzero(at < 0).tolist()]
                    rare = s == RARE
                    base = math.log10(end_count + 1) + float(lc.sum())
                    open_[number] = [doc_id, held, len(tokens) + 1, len(tokens) - len(rest) + int(end_count > 0), base, float(lc[rare].sum()) - rare_total * int(rare.sum()), rest]
                    yield number, np.append(s, END)
                    number += 1

        np.seterr(over="ignore")
        one_thread()
        track, inputs = Lanes(lanes, span, own.hidden), own.inputs(slice(None))
        for x, y, number, first in track.windows(documents()):
            states, _, track.state = own.forward(x, first > 0, track.state, inputs)
            logp, _, _ = own.output(flat_states(states), y.ravel())
            flat = number.ravel()
            used = flat >= 0
            low = int(flat[used].min())  # every window has a document
            at = np.where(used, flat - low, 0)
            total = np.bincount(at, np.where(used, logp, 0.0)) / math.log(10)
            for n in np.flatnonzero(np.bincount(at[used])).tolist():
                sums[n + low] = sums.get(n + low, 0.0) + float(total[n])
            for n in flat[(y.ravel() == END) & used].tolist():
                d = open_.pop(n)
                out.append((*d[:5], d[5] + sums.pop(n), d[6]))
            if len(out) >= 512:
                yield _batch(out)
                out = []
        if out:
            yield _batch(out)

    return docs.select(F.col("doc_id").cast("long"), "held_out", text_or_empty().cast("binary").alias("text")).mapInArrow(score, PARTS)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.list_(pa.binary())]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["doc_id", "held_out", "n_tokens", "known", "base", "model", "rest"])


def held_out(column: str = "doc_id") -> Column:
    return crc_remainder(column, 7) == 2


def score_documents(docs: DataFrame, symbols: int | None = None, table: int = 65_536, **training) -> DataFrame:
    """Learns from what is not held out; per document doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    own = docs.select("doc_id", "text", held_out().alias("held_out"))
    learn = own.where(~F.col("held_out"))
    corpus, counts = corpus_of(learn, symbols, table)
    net = train(learn, corpus, **training)
    parts = written(scored(own, corpus, net).withColumn("row", F.monotonically_increasing_id()), "scored")
    rest = parts.select("row", F.explode("rest").alias("w")).select("row", F.col("w").alias("word"))
    found = rest.join(counts.hint("shuffle_hash"), "word").groupBy("row").agg(F.sum(F.log10(F.col("c") + 1)).alias("more"), F.count("*").alias("met"))
    total = F.lit(math.log10(corpus.tokens + corpus.distinct + 1))
    return parts.drop("rest").join(found, "row", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("met", F.lit(0))).alias("n_known"), F.lit(corpus.tokens).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("more", F.lit(0.0)) - F.col("n_tokens") * total).alias("base_score"), (F.col("model") + F.coalesce("more", F.lit(0.0))).alias("score"),
    )
