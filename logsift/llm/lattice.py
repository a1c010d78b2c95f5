"""Subword lattice: the probability of a word over all its segmentations into pieces.

Pieces are byte strings; a leading space marks the start of a word. Every single
byte is a piece, so every word has a segmentation. ``Lattice`` walks a trie over
many words at once, then runs the forward recursion in log space; the backward
recursion gives expected piece counts for re-estimation.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np

CHUNK = 1 << 15
#: Words of more bytes are walked one at a time, in segments of starts, in memory linear in their length.
LONG, SEGMENT = 1024, 1 << 16


def existing_vocabulary(path: str) -> tuple[list[bytes], np.ndarray]:
    """Pieces of a sentencepiece model, and the log weights that its scores stand for.

    Its scores are negative ranks, most frequent piece first; a power law over the rank makes them log weights. Control pieces are left out, byte pieces become
    single bytes, and bytes that the model lacks are added with the lowest weight.
    """
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    weights: dict[bytes, float] = {}
    for k in range(model.get_piece_size()):
        if model.is_control(k) or model.is_unknown(k) or model.is_unused(k):
            continue
        text = model.id_to_piece(k)
        piece = bytes([int(text[3:5], 16)]) if model.is_byte(k) else text.replace("▁", " ").encode()
        if piece.strip(b" ") != piece.lstrip(b" ") or len(piece) - len(piece.lstrip(b" ")) > 1 or piece != piece.lower():
            continue  # pieces of several spaces or with A-Z can't occur in lower-cased words
        score = -float(model.get_score(k)) if not model.is_byte(k) else float(model.get_piece_size())
        weights[piece] = max(weights.get(piece, -np.inf), -np.log(score + 20.0))
    least = min(weights.values())
    for b in range(256):
        weights.setdefault(bytes([b]), least)
    pieces = sorted(weights)
    w = np.array([weights[p] for p in pieces])
    return pieces, w - np.log(np.exp(w).sum())


class Trie:
    """Pieces as a transition table: row of a node, column of a byte class."""

    def __init__(self, pieces: list[bytes]):
        used = sorted({b for p in pieces for b in p})
        self.column = np.zeros(256, np.int64)
        self.column[used] = np.arange(len(used))
        self.width = len(used)
        nodes: list[dict[int, int]] = [{}]
        self.piece = [-1]
        self.longest = max(map(len, pieces))
        for k, p in enumerate(pieces):
            at = 0
            for b in p:
                if b not in nodes[at]:
                    nodes[at][b] = len(nodes)
                    nodes.append({})
                    self.piece.append(-1)
                at = nodes[at][b]
            self.piece[at] = k
        self.piece = np.array(self.piece, np.int32)
        self.next = np.zeros((len(nodes), self.width), np.int32)
        for k, n in enumerate(nodes):
            for b, to in n.items():
                self.next[k, self.column[b]] = to
        self.next = self.next.ravel()


class Lattice:
    def __init__(self, trie: Trie, log_p: np.ndarray):
        self.trie, self.log_p = trie, log_p

    def _edges(self, words: list[bytes], starts: int | None = None):
        """(word, start, length, piece) of every edge, of the first `starts` starts; words of one batch."""
        size = np.array([len(w) for w in words])
        raw = self.trie.column[np.frombuffer(b"".join(words), np.uint8)]
        word = np.repeat(np.arange(len(words)), size)
        start = np.arange(len(raw)) - np.repeat(np.cumsum(size) - size, size)
        at = np.arange(len(raw) if starts is None else starts)
        node, left = np.zeros(len(at), np.int64), (size[word] - start)[at]
        out = []
        for k in range(self.trie.longest):
            go = left > k
            at, node, left = at[go], node[go], left[go]
            node = self.trie.next[node * self.trie.width + raw[at + k]]
            go = node > 0
            at, node, left = at[go], node[go], left[go]
            if not len(at):
                break
            piece = self.trie.piece[node]
            hit = piece >= 0
            out.append((word[at[hit]], start[at[hit]], k + 1, piece[hit]))
        return size, out

    def _segment(self, word: bytes, a: int):
        """Edges from starts a to a + SEGMENT of one word, by start: first edge of each start, lengths, pieces."""
        n = min(SEGMENT, len(word) - a)
        _, edges = self._edges([word[a : a + n + self.trie.longest]], n)
        start, k, p = (np.concatenate(x) for x in ([e[1] for e in edges], [np.full(len(e[1]), e[2]) for e in edges], [e[3] for e in edges]))
        order = np.argsort(start, kind="stable")
        return n, np.searchsorted(start[order], np.arange(n + 1)), start[order], k[order], p[order]

    def _long(self, word: bytes, count: float, expected: np.ndarray | None) -> float:
        """As _run, for one word: probabilities of the last few ends, scaled anew as they get small."""
        size, wide = len(word), self.trie.longest
        ahead, scale = [1.0] + [0.0] * wide, 0.0  # ahead[k]: of the end k further on
        alpha = np.empty(size + 1 if expected is not None else 1)
        for a in range(0, size, SEGMENT):
            n, first, _, k, p = self._segment(word, a)
            first, k, weight = first.tolist(), k.tolist(), np.exp(self.log_p[p]).tolist()
            for s in range(n):
                here = ahead[0]
                if here < 1e-150:
                    scale += math.log(here)
                    ahead, here = [x / here for x in ahead], 1.0
                if expected is not None:
                    alpha[a + s] = math.log(here) + scale
                for e in range(first[s], first[s + 1]):
                    ahead[k[e]] += here * weight[e]
                del ahead[0]
                ahead.append(0.0)
        total = math.log(ahead[0]) + scale
        if expected is not None:
            beta, behind, scale = np.zeros(size + 1), [1.0] + [0.0] * wide, 0.0  # behind[k]: of the start k further on
            for a in range((size - 1) // SEGMENT * SEGMENT, -1, -SEGMENT):
                n, first, start, k, p = self._segment(word, a)
                lengths, weight, firsts = k.tolist(), np.exp(self.log_p[p]).tolist(), first.tolist()
                for s in range(n - 1, -1, -1):
                    here = sum(behind[lengths[e] - 1] * weight[e] for e in range(firsts[s], firsts[s + 1]))
                    if here < 1e-150:
                        scale += math.log(here)
                        behind, here = [x / here for x in behind], 1.0
                    beta[a + s] = math.log(here) + scale
                    behind.insert(0, here)
                    del behind[-1]
                share = np.exp(alpha[a + start] + self.log_p[p] + beta[a + start + k] - total) * count
                expected += np.bincount(p, weights=share, minlength=len(expected))
        return total

    def _run(self, words: list[bytes], counts: np.ndarray | None, expected: np.ndarray | None) -> np.ndarray:
        size, edges = self._edges(words)
        n, most = len(words), int(size.max())
        wide = max(k for _, _, k, _ in edges)
        log = np.full((n, most + 1, wide + 1), -np.inf, np.float64)  # by word, end, length
        for w, s, k, p in edges:
            log[w, s + k, k] = self.log_p[p]
        alpha = np.full((n, most + 1), -np.inf)
        alpha[:, 0] = 0
        for end in range(1, most + 1):
            k = min(end, wide)
            terms = alpha[:, end - k : end][:, ::-1] + log[:, end, 1 : k + 1]
            top = terms.max(axis=1)
            top[~np.isfinite(top)] = 0
            with np.errstate(divide="ignore"):
                alpha[:, end] = top + np.log(np.exp(terms - top[:, None]).sum(axis=1))
        total = alpha[np.arange(n), size]
        if expected is not None:
            beta = np.full((n, most + 1), -np.inf)
            beta[np.arange(n), size] = 0
            for start in range(most - 1, -1, -1):
                k = min(most - start, wide)
                ahead = np.stack([log[:, start + j, j] + beta[:, start + j] for j in range(1, k + 1)], axis=1)
                top = ahead.max(axis=1)
                top[~np.isfinite(top)] = 0
                with np.errstate(divide="ignore"):
                    value = top + np.log(np.exp(ahead - top[:, None]).sum(axis=1))
                beta[:, start] = np.where(size > start, value, beta[:, start])
            for w, s, k, p in edges:
                share = np.exp(alpha[w, s] + self.log_p[p] + beta[w, s + k] - total[w]) * counts[w]
                expected += np.bincount(p, weights=share, minlength=len(expected))
        return total

    def log_probability(self, words: list[bytes], counts=None, expected=None) -> np.ndarray:
        """Natural log of each word's probability; adds count times expected pieces of each to expected, if given."""
        out = np.zeros(len(words))
        order = np.argsort([len(w) for w in words], kind="stable")
        counts = None if counts is None else np.asarray(counts, float)
        a = 0
        while a < len(order):
            # batches of words of like length: the table is words * length * longest piece
            if len(words[order[a]]) > LONG:
                k = order[a]
                out[k] = self._long(words[k], 0.0 if counts is None else float(counts[k]), expected)
                a += 1
                continue
            b, longest = a, 0
            while b < len(order) and len(words[order[b]]) <= LONG and (b == a or (b - a + 1) * (len(words[order[b]]) + 1) <= CHUNK):
                longest = len(words[order[b]])
                if longest > 2 * len(words[order[a]]) + 8:
                    break
                b += 1
            part = order[a : max(b, a + 1)]
            a = max(b, a + 1)
            chosen = [words[k] for k in part]
            out[part] = self._run(chosen, None if counts is None else counts[part], expected)
        return out


def reestimate(log_p: np.ndarray, expected: np.ndarray, smooth: float = 0.1) -> np.ndarray:
    """Piece log-probabilities from expected counts; smoothing is spread as the old probabilities, so that no piece loses all."""
    mass = expected + smooth * len(expected) * np.exp(log_p)
    return np.log(mass / mass.sum())


def counted(words: list[bytes]) -> tuple[list[bytes], np.ndarray]:
    c = Counter(words)
    return list(c), np.array(list(c.values()), float)
