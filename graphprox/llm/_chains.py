"""Many label chains at once: each is cut into segments that run side by side, one step at a time.

A segment is solved for every state that could stand before it, so segments need nothing from one another
until their small matrices are chained. Time per block follows its words; a very long text is no longer a
sequential loop over its words.
"""

from __future__ import annotations

import numpy as np

SEGMENT = 384
#: With more labels than this, chains are not cut: a segment's tables take the square of the labels.
MANY_LABELS = 16


class Layout:
    """Segments of the chains whose positions ``first`` delimits; ordered by length for the step loops."""

    def __init__(self, first: np.ndarray, size: int = SEGMENT):
        count = np.diff(first)
        k = -(-count // size)
        self.rows = len(count)
        row = np.repeat(np.arange(self.rows), k)
        index = np.arange(len(row)) - np.repeat(np.cumsum(k) - k, k)
        start = first[row] + index * size
        length = np.minimum(size, first[row + 1] - start)
        order = np.argsort(-length, kind="stable")
        self.row, self.index, self.start, self.length = row[order], index[order], start[order], length[order]
        self.steps = int(length.max()) if len(length) else 0
        self.active = np.searchsorted(-self.length, -np.arange(self.steps), "left")  # segments longer than t
        self.rounds = int(self.index.max()) + 1 if len(row) else 0
        self.by_round = [np.flatnonzero(self.index == j) for j in range(self.rounds)]
        self.of_position = np.empty(int(count.sum()), np.int64)
        if len(row):
            self.of_position[:] = np.repeat(np.argsort(order, kind="stable"), length)


def viterbi(scores: np.ndarray, first: np.ndarray, penalty: float) -> np.ndarray:
    """Best label of each position when each change of label costs ``penalty``; ties stay with the label before, then the lower number."""
    n, k = scores.shape
    if k > MANY_LABELS:
        return _viterbi_uncut(scores, first, penalty)
    lay = Layout(first)
    s = len(lay.row)
    best = np.where(np.eye(k, dtype=bool), 0.0, -1e30)[None].repeat(s, 0)
    back = np.empty((n, k, k), np.uint8)
    own = np.arange(k, dtype=np.uint8)
    for t in range(lay.steps):
        a = lay.active[t]
        at = lay.start[:a] + t
        b = best[:a]
        top = b.argmax(2)
        switch = np.take_along_axis(b, top[:, :, None], 2) - penalty
        take = switch > b
        back[at] = np.where(take, top[:, :, None].astype(np.uint8), own)
        best[:a] = np.where(take, switch, b) + scores[at][:, None, :]
    value = np.zeros((lay.rows, k))
    entry = np.zeros((s, k), np.int64)
    for who in lay.by_round:
        total = value[lay.row[who]][:, :, None] + best[who]
        entry[who] = total.argmax(1)
        value[lay.row[who]] = total.max(1)
    state = value.argmax(1)
    before, now = np.zeros(s, np.int64), np.zeros(s, np.int64)
    for who in lay.by_round[::-1]:
        now[who] = state[lay.row[who]]
        before[who] = entry[who, now[who]]
        state[lay.row[who]] = before[who]
    label = np.zeros(n, np.uint8)
    for t in range(lay.steps - 1, -1, -1):
        a = lay.active[t]
        at = lay.start[:a] + t
        label[at] = now[:a]
        now[:a] = back[at, before[:a], now[:a]]
    return label


def _viterbi_uncut(scores: np.ndarray, first: np.ndarray, penalty: float) -> np.ndarray:
    """:func:`viterbi` over whole chains, all at the same step: one number for each position and label."""
    n, k = scores.shape
    kind = np.uint16 if k <= 1 << 16 else np.uint32
    lay = Layout(first, max(1, int(np.diff(first).max(initial=0))))
    best = np.zeros((len(lay.row), k))
    back, own = np.empty((n, k), kind), np.arange(k, dtype=kind)
    for t in range(lay.steps):
        a = lay.active[t]
        at = lay.start[:a] + t
        top = best[:a].argmax(1)
        switch = best[np.arange(a), top][:, None] - penalty
        take = switch > best[:a]
        back[at] = np.where(take, top[:, None].astype(kind), own)
        best[:a] = np.where(take, switch, best[:a]) + scores[at]
    label, now = np.zeros(n, kind), best.argmax(1)
    for t in range(lay.steps - 1, -1, -1):
        a = lay.active[t]
        at = lay.start[:a] + t
        label[at] = now[:a]
        now[:a] = back[at, now[:a]]
    return label


def marginals(potential: np.ndarray, transition: np.ndarray, first: np.ndarray, pairs: bool = False):
    """Forward-backward: label probabilities of each position, and with ``pairs`` the expected label changes.

    ``potential`` (positions x labels) is positive; a virtual label 0 stands before each chain.
    """
    n, k = potential.shape
    lay = Layout(first)
    s = len(lay.row)
    eye = np.eye(k)
    ahead, behind = np.empty((n, k, k)), np.empty((n, k, k))
    m = np.repeat(eye[None], s, 0)
    for t in range(lay.steps):
        a = lay.active[t]
        at = lay.start[:a] + t
        m[:a] = (m[:a] @ transition) * potential[at][:, None, :]
        m[:a] /= m[:a].sum((1, 2), keepdims=True)
        ahead[at] = m[:a]
    r = np.repeat(eye[None], s, 0)
    for t in range(lay.steps - 1, -1, -1):
        a = lay.active[t]
        at = lay.start[:a] + t
        behind[at] = r[:a]
        r[:a] = transition @ (potential[at][:, :, None] * r[:a])
        r[:a] /= r[:a].sum((1, 2), keepdims=True)
    enter, leave = np.zeros((s, k)), np.ones((s, k))
    message = np.tile(eye[0], (lay.rows, 1))
    for who in lay.by_round:
        enter[who] = message[lay.row[who]]
        out = np.einsum("sa,sab->sb", enter[who], m[who])
        message[lay.row[who]] = out / out.sum(1, keepdims=True)
    message = np.ones((lay.rows, k))
    for who in lay.by_round[::-1]:
        leave[who] = message[lay.row[who]]
        out = np.einsum("sab,sb->sa", r[who], leave[who])
        message[lay.row[who]] = out / out.sum(1, keepdims=True)
    seg = lay.of_position
    alpha = np.einsum("na,nab->nb", enter[seg], ahead)
    beta = np.einsum("nab,nb->na", behind, leave[seg])
    p = alpha * beta
    p /= p.sum(1, keepdims=True)
    if not pairs:
        return p
    prior = np.empty((n, k))
    prior[1:] = alpha[:-1]
    prior[first[:-1][np.diff(first) > 0]] = eye[0]
    joint = prior[:, :, None] * transition * (potential * beta)[:, None, :]
    joint /= joint.sum((1, 2), keepdims=True)
    return p, joint.sum(0)
