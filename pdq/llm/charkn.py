"""Interpolated Kneser-Ney models over the characters of words, for several classes at once, in sorted hash arrays.

A word is read with marks before and after it; a character's context is at most order - 1 characters and never leaves
the word. Each order has a sorted array of the hashes of its n-grams beside their log probabilities in every class, and one of its
contexts beside their backoff weights, so a lookup is a binary search. With shared backoff, the lower orders' counts
are pooled over the classes, so a class without an n-gram falls back to what all classes have seen.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from . import kernel as K

MARK, END = 2, 3
#: Lower case of the code points under U+0250.
_FOLD = np.array([ord(c) if len(c := chr(i).lower()) == 1 else i for i in range(0x250)], np.uint32)


def padded(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words in UTF-8, one after the other, as (prefix sums of hashes, word and depth of each position, first positions)."""
    points, at = K.decode(buf, offs)
    low = points < len(_FOLD)
    points = points.copy()
    points[low] = _FOLD[points[low]]
    size = np.diff(at) + 2
    first = np.zeros(len(size) + 1, np.int64)
    np.cumsum(size, out=first[1:])
    seq = np.full(first[-1], MARK, np.uint64)
    word = np.repeat(np.arange(len(size)), size)
    depth = np.arange(first[-1]) - first[word]
    seq[first[1:] - 1] = END
    seq[(depth > 0) & (depth < size[word] - 1)] = points
    sums = np.zeros(len(seq) + 1, K.U)
    np.cumsum(K.mix(seq + K.U(1)) * K.powers(len(seq))[1][: len(seq)], out=sums[1:])
    return sums, word, depth, first


def grams(sums: np.ndarray, at: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k symbols that end at the given positions."""
    return K.span(sums, at - k + 1, at + 1)


def _totals(index: np.ndarray, n: int, weights: np.ndarray) -> np.ndarray:
    return np.stack([np.bincount(index, weights[:, c], minlength=n) for c in range(weights.shape[1])], 1)


def _find(keys: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(keys):
        return np.zeros(len(h), np.int64), np.zeros(len(h), bool)
    at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
    return at, keys[at] == h


@dataclass
class CharKN:
    order: int
    keys: list[np.ndarray]
    logp: list[np.ndarray]
    contexts: list[np.ndarray]
    backoff: list[np.ndarray]
    unseen: np.ndarray

    @staticmethod
    def fit(words: pa.Array, counts: np.ndarray, order: int = 5, discount: float = 0.75, shared: bool = False) -> CharKN:
        """counts: a row for each word, a column for each class."""
        sums, word, depth, _ = padded(*K.buffers(words))
        pos = np.flatnonzero(depth > 0)
        found: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        above = None
        for k in range(order, 0, -1):
            at = pos[depth[pos] >= k - 1] if k == order else pos[depth[pos] == k - 1]
            own = counts[word[at]].astype(np.float32)  # counts stay exact below 2**24
            if above is not None:  # each n-gram of the order above counts once for what follows its first character
                at, own = np.concatenate([at, above[0]]), np.concatenate([own, above[1]])
            keys, rep, inv = np.unique(grams(sums, at, k), return_index=True, return_inverse=True)
            total = _totals(inv, len(keys), own).astype(np.float32)
            found[k] = keys, at[rep].astype(np.int32 if len(word) < 1 << 31 else np.int64), total
            seen = (total > 0).astype(np.float32)
            if shared:
                seen[:] = seen.max(1, keepdims=True)
            above = at[rep], seen
        classes = counts.shape[1]
        letters = 256 + len(found[1][0])
        del above
        keys, logp, contexts, backoff = [np.zeros(0, K.U)], [np.zeros((0, classes), np.float32)], [], []
        below = None
        for k in range(1, order + 1):
            hashes, rep, total = found.pop(k)
            rep, total = rep.astype(np.int64), total.astype(float)
            ctx, inv = np.unique(grams(sums, rep - 1, k - 1), return_inverse=True) if k > 1 else (np.zeros(1, K.U), np.zeros(len(rep), np.int64))
            sum_c = _totals(inv, len(ctx), total)
            kinds = _totals(inv, len(ctx), (total > 0).astype(float))
            bow = np.where(sum_c > 0, discount * kinds / np.maximum(sum_c, 1), 1.0)
            lower = np.full((len(rep), classes), 1 / letters) if below is None else below[1][_find(below[0], grams(sums, rep, k - 1))[0]]
            with np.errstate(divide="ignore", invalid="ignore"):
                p = np.where(sum_c[inv] > 0, np.maximum(total - discount, 0) / sum_c[inv], 0) + bow[inv] * lower
            below = hashes, p
            keys.append(hashes)
            logp.append(np.log(p).astype(np.float32))
            contexts.append(ctx)
            backoff.append(np.log(bow).astype(np.float32))
        return CharKN(order, keys, logp, contexts, backoff, (backoff[0][0] - np.log(letters)).astype(np.float32))

    def score(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Log probability of each word in each class, and how many characters (with the end) it predicts."""
        n, classes = len(offs) - 1, len(self.unseen)
        if not n:
            return np.zeros((0, classes)), np.zeros(0, np.int64)
        sums, word, depth, first = padded(buf, offs)
        total = np.zeros((len(depth), classes), np.float32)
        open_at = np.flatnonzero(depth > 0)
        for k in range(self.order, 0, -1):
            ready = depth[open_at] >= k - 1
            now, later = open_at[ready], open_at[~ready]
            at, hit = _find(self.keys[k], grams(sums, now, k))
            total[now[hit]] += self.logp[k][at[hit]]
            missed = now[~hit]
            if k == 1:
                total[missed] += self.unseen
                break
            at, hit = _find(self.contexts[k - 1], grams(sums, missed - 1, k - 1))
            total[missed[hit]] += self.backoff[k - 1][at[hit]]
            open_at = np.concatenate([missed, later])
        return np.add.reduceat(total.astype(np.float64), first[:-1], axis=0), np.diff(first) - 1

    def nbytes(self) -> int:
        return sum(a.nbytes for part in (self.keys, self.logp, self.contexts, self.backoff) for a in part)


def word_counts(batches, label_column: int, classes: list, once: bool = False) -> pa.RecordBatch | None:
    """(word, counts of each class) over all batches of (text, label); words lower-cased in ASCII, as `distinct` reads them. once: a word counts once a document."""
    total: dict[bytes, np.ndarray] = {}
    for batch in batches:
        buf, offs = K.buffers(batch.column(0))
        labels = batch.column(label_column).to_pylist()
        code = np.array([classes.index(x) if x in classes else -1 for x in labels], np.int64)
        for lo, hi, b, o in K.blocks(buf, offs):
            b, words, index, doc = distinct(b, o)
            if once:
                pair = np.unique(doc * len(words) + index)
                doc, index = pair // len(words), pair % len(words)
            who = code[lo:hi][doc]
            for c in range(len(classes)):
                m = K.sum_by(index[who == c], len(words) - 1)
                for i in np.flatnonzero(m):
                    w = b[words[i] : words[i + 1]].tobytes()
                    if w not in total:
                        total[w] = np.zeros(len(classes), np.int64)
                    total[w][c] += m[i]
    if not total:
        return None
    return pa.RecordBatch.from_pydict({"word": [w.decode("utf-8", "replace") for w in total], "n": [v.tolist() for v in total.values()]}, schema=pa.schema([("word", pa.string()), ("n", pa.list_(pa.int64()))]))


def distinct(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The distinct words of a block, lower-cased in ASCII: their bytes and offsets, and which of them each word of the text is, and its document."""
    start, end, doc = K.words(buf, offs)
    h = K.span(K.prefix(buf, K.BYTE_LOWER), start, end)
    _, first, index = np.unique(h, return_index=True, return_inverse=True)
    out, at = K.gather(buf, start[first], end[first])
    return K.LOWER[out], at, index, doc
