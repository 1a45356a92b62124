"""Subword lattice: the marginal probability of a word over all its segmentations into pieces of a vocabulary.

A word is a blank and its bytes; an edge is a piece that equals a span of it, and each single byte is an edge of its own, so every word has a path.
Forward and backward recursions run in log space, for all words of a block at once, depth by depth.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from . import kernel as K

#: Pieces of a block of words are sought at most this many words at a time.
AT_ONCE = 20_000


def load_vocabulary(path: str) -> tuple[list[bytes], np.ndarray]:
    """Pieces as bytes (a blank for the mark of a word's start) and starting log probabilities from the vocabulary's own scores.

    Scores of a merge vocabulary are minus the rank of a piece, read as Zipf's law; pieces for single bytes rank last.
    """
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    best: dict[bytes, float] = {bytes([b]): -float(model.get_piece_size()) for b in range(256)}
    for i in range(model.get_piece_size()):
        if model.is_byte(i) or model.is_control(i) or model.is_unknown(i):
            continue
        piece = model.id_to_piece(i).replace("▁", " ").encode()
        if b" " not in piece[1:] and piece and model.get_score(i) > -1e8:
            best[piece] = max(best.get(piece, -np.inf), model.get_score(i))
    pieces = sorted(best)
    logp = -np.log(10 - np.array([best[p] for p in pieces]))
    return pieces, logp - np.logaddexp.reduce(logp)


class Lattice:
    def __init__(self, pieces: list[bytes], logp: np.ndarray):
        self.logp = logp
        buf, offs = K.buffers(pa.array(pieces, pa.binary()))
        h, size = K.span(K.prefix(buf), offs[:-1], offs[1:]), np.diff(offs)
        self.sizes = [(int(n), np.sort(h[size == n]), np.flatnonzero(size == n)[np.argsort(h[size == n])]) for n in np.unique(size)]

    def _edges(self, buf, offs):
        """Node of each edge's start and end, its piece, and the depth of its end. A word of n bytes has n + 2 nodes: before the blank, and after each of its symbols."""
        size = np.diff(offs) + 1
        first = np.zeros(len(size) + 1, np.int64)
        np.cumsum(size, out=first[1:])
        word = np.repeat(np.arange(len(size)), size)
        seq = np.full(first[-1], 32, np.uint8)
        inner = np.ones(first[-1], bool)
        inner[first[:-1]] = False
        seq[inner] = buf
        left = first[1:][word] - np.arange(first[-1])
        sums = K.prefix(seq)
        node = np.arange(first[-1]) + word
        start, end, piece = [], [], []
        for n, keys, ids in self.sizes:
            at = np.flatnonzero(left >= n)
            if not len(at):
                break
            h = K.span(sums, at, at + n)
            pos = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
            hit = keys[pos] == h
            start.append(node[at[hit]])
            end.append(start[-1] + n)
            piece.append(ids[pos[hit]])
        start, end, piece = np.concatenate(start), np.concatenate(end), np.concatenate(piece)
        origin = first[:-1] + np.arange(len(size))
        depth = end - np.repeat(origin, size + 1)[end]
        return start, end, piece, depth, origin, size

    @staticmethod
    def _sweep(value: np.ndarray, source: np.ndarray, target: np.ndarray, weight: np.ndarray, level: np.ndarray) -> None:
        """value[target] = log sum of exp(value[source] + weight), level by level."""
        order = np.lexsort((target, level))
        source, target, weight, level = source[order], target[order], weight[order], level[order]
        cuts = np.flatnonzero(np.diff(level, prepend=-1))
        for lo, hi in zip(cuts, [*cuts[1:], len(level)], strict=True):
            v = value[source[lo:hi]] + weight[lo:hi]
            t = target[lo:hi]
            at = np.flatnonzero(np.diff(t, prepend=-1))
            top = np.maximum.reduceat(v, at)
            v = np.exp(v - np.repeat(top, np.diff(at, append=len(t))))
            value[t[at]] = top + np.log(np.add.reduceat(v, at))

    def score(self, buf: np.ndarray, offs: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Natural log probability of each word; with counts, the expected number of each piece too."""
        out, expected = np.zeros(len(offs) - 1), np.zeros(len(self.logp))
        lo, n = 0, len(offs) - 1
        while lo < n:
            hi = min(n, lo + AT_ONCE, max(lo + 1, int(np.searchsorted(offs, offs[lo] + 16 * AT_ONCE))))
            b, o = buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
            start, end, piece, depth, origin, size = self._edges(b, o)
            weight = self.logp[piece]
            alpha = np.zeros(int(origin[-1] + size[-1] + 1))
            self._sweep(alpha, start, end, weight, depth)
            out[lo:hi] = z = alpha[origin + size]
            if counts is not None:
                beta = np.zeros(len(alpha))
                word = np.repeat(np.arange(hi - lo), size + 1)
                self._sweep(beta, end, start, weight, size[word[start]] - (start - origin[word[start]]))
                p = np.exp(alpha[start] + weight + beta[end] - z[word[start]]) * counts[lo:hi][word[start]]
                expected += np.bincount(piece, p, minlength=len(expected))
            lo = hi
        return out, expected
