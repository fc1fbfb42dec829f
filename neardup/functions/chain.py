"""Inference in linear chains, for many sequences at once.

Sequences are cut into chunks. For all chunks together the transfer matrix from the label
before a chunk to the label at its end is made; a scan over the chunks of each sequence
gives the messages at the cuts; then all chunks are filled in from both sides at once. The
number of array steps depends on the chunk's length and the longest sequence's number of
chunks, not on the number of sequences.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

CHUNK = 64


@dataclass
class Chains:
    """Result of :func:`infer`: marginals of each position, expected transitions, log Z of each sequence."""

    marginals: np.ndarray
    transitions: np.ndarray
    log_z: np.ndarray


def normed(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    s = v.sum(-1, keepdims=True)
    s[s == 0] = 1
    return v / s, s[..., 0]


def infer(scores: np.ndarray, lengths: np.ndarray, transition: np.ndarray, start: np.ndarray, end: np.ndarray, chunk: int = CHUNK) -> Chains:
    """Forward-backward. ``scores``: (positions of all sequences, labels), log domain like all weights."""
    n, k = scores.shape
    lengths = np.asarray(lengths, np.int64)
    log_z = np.zeros(len(lengths))
    if not n:
        return Chains(np.zeros((0, k)), np.zeros((k, k)), log_z)
    shift = scores.max(1)
    psi = np.exp(scores - shift[:, None])
    A, first_row, last_col = np.exp(transition), np.exp(start), np.exp(end)
    offsets = np.r_[0, np.cumsum(lengths)]
    per = -(-lengths // chunk)
    seq = np.repeat(np.arange(len(lengths)), per)
    rank = np.arange(len(seq)) - np.repeat(np.cumsum(per) - per, per)
    begin = offsets[seq] + rank * chunk
    size = np.minimum(chunk, offsets[seq + 1] - begin)
    order = np.argsort(-size, kind="stable")  # at step s the first live[s] chunks go on
    back = np.empty_like(order)
    back[order] = np.arange(len(order))
    seq, rank, begin, size = seq[order], rank[order], begin[order], size[order]
    first = rank == 0
    live = [int((size > s).sum()) for s in range(int(size.max()))]
    C = len(seq)

    def before(v: np.ndarray, s: int, rows: int) -> np.ndarray:
        """What comes to step s by the transition, or from the start."""
        out = v @ A
        if s == 0 and first[:rows].any():
            out[first[:rows]] = first_row
        return out

    M = np.broadcast_to(np.eye(k), (C, k, k)).copy()
    if int(per.max()) > 1:
        for s, rows in enumerate(live):
            step = before(M[:rows].reshape(-1, k), -1, rows).reshape(rows, k, k)
            if s == 0:
                step[first] = first_row
            step *= psi[begin[:rows] + s][:, None, :]
            if s % 4 == 3 or s == len(live) - 1:
                step /= np.maximum(step.max((1, 2), keepdims=True), 1e-300)
            M[:rows] = step
    # Messages at the cuts, by the number of the chunk inside its sequence.
    enter, leave = np.zeros((C, k)), np.zeros((C, k))
    head = np.cumsum(per) - per
    enter[back[head[per > 0]], 0] = 1
    leave[back[(head + per - 1)[per > 0]]] = last_col
    for r in range(1, int(per.max())):
        own = np.flatnonzero(per > r)
        here, prev = back[head[own] + r], back[head[own] + r - 1]
        enter[here] = normed(np.einsum("ci,cij->cj", enter[prev], M[prev]))[0]
    for r in range(int(per.max()) - 1, 0, -1):
        own = np.flatnonzero(per > r)
        here, prev = back[head[own] + r], back[head[own] + r - 1]
        leave[prev] = normed(np.einsum("cij,cj->ci", M[here], leave[here]))[0]
    alpha = np.zeros((len(live), C, k))
    v, logs = enter.copy(), np.zeros(C)
    for s, rows in enumerate(live):
        new, scale = normed(before(v[:rows], s, rows) * psi[begin[:rows] + s])
        v[:rows], alpha[s, :rows] = new, new
        logs[:rows] += np.log(np.maximum(scale, 1e-300))
    np.add.at(log_z, seq, logs)
    tail = back[(head + per - 1)[per > 0]]
    log_z[seq[tail]] += np.log(np.maximum(v[tail] @ last_col, 1e-300))
    log_z += np.bincount(np.repeat(np.arange(len(lengths)), lengths), shift, len(lengths))
    marginals, moved, b = np.zeros((n, k)), np.zeros((k, k)), leave.copy()
    for s in range(len(live) - 1, -1, -1):
        rows = live[s]
        at = begin[:rows] + s
        marginals[at] = normed(alpha[s, :rows] * b[:rows])[0]
        ahead = psi[at] * b[:rows]
        come = alpha[s - 1, :rows] if s else enter[:rows]
        step = normed(ahead @ A.T)[0]
        total = np.einsum("ci,ci->c", come, ahead @ A.T)
        share = come / np.maximum(total, 1e-300)[:, None]
        if s == 0:
            share[first[:rows]] = 0
        moved += (share.T @ ahead) * A
        b[:rows] = step
    return Chains(marginals, moved, log_z)


def viterbi(scores: np.ndarray, lengths: np.ndarray, transition: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Best labels of each position; ties go to the smaller label. All sequences go in step."""
    n, k = scores.shape
    lengths = np.asarray(lengths, np.int64)
    order = np.argsort(-lengths, kind="stable")
    order = order[lengths[order] > 0]
    begin, size = (np.cumsum(lengths) - lengths)[order], lengths[order]
    out = np.zeros(n, np.int64)
    if not len(order):
        return out
    best = np.zeros((len(order), k))
    back = np.zeros((n, k), np.int64)
    for t in range(int(size.max())):
        rows = int((size > t).sum())
        at = begin[:rows] + t
        if t:
            ways = best[:rows, :, None] + transition
            back[at] = ways.argmax(1)
            best[:rows] = ways.max(1) + scores[at]
        else:
            best[:rows] = start + scores[at]
    label = (best + end).argmax(1)
    for t in range(int(size.max()) - 1, -1, -1):
        rows = int((size > t).sum())
        at = begin[:rows] + t
        out[at] = label[:rows]
        if t:
            label[:rows] = back[at, label[:rows]]
    return out
