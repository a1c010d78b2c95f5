"""The sequence model: a hidden semi-Markov model over (delay, symbol) sequences.

From state i the model aims for another state j with probability p_ij and gets
there within tau with G_ij(tau), a duration distribution function; so the kernel
after a delay tau is p_ij G_ij(tau) for i != j and sum_j p_ij (1 - G_ij(tau)) for
staying. Rows sum to one, hence log-likelihoods are never above 0. Symbols are
emitted with (1 - w) b_j(o) + w q(o), q uniform or given.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scale import spread
from ..plans.scratch import stored

FLOOR = 1e-300
#: Numbers in a kernel of all sequences and models that are scored together: what a core's cache holds.
BATCH = 1 << 16
#: The same for all steps of the sequences that are trained together.
TRAINED = 1 << 17


def one_less_exp(x: np.ndarray) -> np.ndarray:
    """1 - exp(-x) of numbers from 0 on, to some 12 digits; many times faster than numpy's expm1."""
    x = np.ascontiguousarray(x)
    small = np.flatnonzero(x < 1e-4) if x.size and x.min() < 1e-4 else None
    g = np.negative(x)
    np.exp(g, out=g)
    np.subtract(1, g, out=g)
    if small is not None:
        y = x.ravel()[small]
        g.ravel()[small] = y * (1 - y / 2 * (1 - y / 3))
    return g


def reached(duration: str, t: np.ndarray, rate: np.ndarray) -> np.ndarray:
    """G of delays and rates. none: plain hidden Markov steps; uniform: reached evenly within twice the mean; discrete: per started second."""
    if duration == "none":
        return np.ones(np.broadcast_shapes(t.shape, rate.shape))
    if duration == "uniform":
        return np.clip(t * rate / 2, 0, 1)
    return one_less_exp((np.ceil(t) if duration == "discrete" else t) * rate)


@dataclass
class Model:
    pi: np.ndarray
    p: np.ndarray
    rate: np.ndarray
    b: np.ndarray
    bg: float = 0.25
    q: np.ndarray | None = None
    duration: str = "exponential"

    @property
    def n_states(self) -> int:
        return len(self.pi)

    def emission(self) -> np.ndarray:
        q = np.full(self.b.shape[1], 1.0 / self.b.shape[1]) if self.q is None else np.asarray(self.q)
        return (1 - self.bg) * self.b + self.bg * q

    def reach(self, tau: np.ndarray) -> np.ndarray:
        """G of each delay: [len(tau), N, N]."""
        return reached(self.duration, np.asarray(tau, float)[:, None, None], self.rate)

    def kernel(self, tau: np.ndarray) -> np.ndarray:
        g = self.reach(tau)
        v = self.p * g
        stay = (self.p * (1 - g)).sum(axis=2)
        n = np.arange(self.n_states)
        v[:, n, n] += stay
        return v


def init(n_states: int, n_symbols: int, seed, mean_delay: float = 60.0, topology: str = "ergodic", bg: float = 0.25, q=None, duration: str = "exponential") -> Model:
    """Random start that depends on seed only. topology: ergodic (a clique) or left-to-right."""
    rng = np.random.default_rng(int.from_bytes(hashlib.md5(str(seed).encode()).digest()[:8], "little"))
    p = rng.uniform(0.5, 1.5, (n_states, n_states))
    np.fill_diagonal(p, 0.0)
    if topology == "left-to-right":
        p = np.triu(p, 1)
        p[-1, -1] = 1.0  # the last state is kept
    elif n_states == 1:
        p[:] = 1.0
    p /= np.maximum(p.sum(axis=1, keepdims=True), FLOOR)
    pi = rng.uniform(0.5, 1.5, n_states)
    if topology == "left-to-right":
        pi = np.eye(n_states)[0] * 0.9 + 0.1 / n_states
    b = rng.uniform(0.5, 1.5, (n_states, n_symbols))
    rate = rng.uniform(0.5, 2.0, (n_states, n_states)) / max(mean_delay, 1e-9)
    return Model(pi / pi.sum(), p, rate, b / b.sum(axis=1, keepdims=True), bg, q, duration)


def forward(m: Model, tau: np.ndarray, sym: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(scaled alpha, scales, kernels). tau[k]: seconds before event k (tau[0] unused); a symbol outside the model has the background alone."""
    e = emitted(m, sym)
    v = m.kernel(tau[1:]) if len(sym) > 1 else np.zeros((0, m.n_states, m.n_states))
    alpha, scale = np.empty((len(sym), m.n_states)), np.empty(len(sym))
    for k in range(len(sym)):
        a = (m.pi if k == 0 else alpha[k - 1] @ v[k - 1]) * e[k]
        scale[k] = max(a.sum(), FLOOR)
        alpha[k] = a / scale[k]
    return alpha, scale, v


def emitted(m: Model, sym: np.ndarray) -> np.ndarray:
    em = m.emission()
    known = (sym >= 0) & (sym < em.shape[1])
    return np.where(known[:, None], em[:, np.where(known, sym, 0)].T, max(m.bg / em.shape[1], FLOOR))


def log_likelihood(m: Model, tau, sym, bound: float = -np.inf) -> float:
    """Log-likelihood of a sequence; -inf once it falls below bound (it can only fall)."""
    if len(sym) == 0:
        return 0.0
    if bound == -np.inf:
        return float(np.log(forward(m, np.asarray(tau, float), np.asarray(sym))[1]).sum())
    e, v, total, a = emitted(m, np.asarray(sym)), m.kernel(np.asarray(tau, float)[1:]), 0.0, m.pi
    for k in range(len(sym)):
        a = (a if k == 0 else a @ v[k - 1]) * e[k]
        s = max(a.sum(), FLOOR)
        total += np.log(s)
        if total < bound:
            return -np.inf
        a = a / s
    return float(total)


def log_likelihoods(m: Model, sequences: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Log-likelihoods of many (tau, sym) sequences at once."""
    return log_likelihood_grid([m], sequences)[:, 0]


def log_likelihood_grid(models: list[Model], sequences: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """[sequence, model]: the recursion runs over all sequences that are still going, those of most moments first, and over all models of a shape."""
    out = np.zeros((len(sequences), len(models)))
    shapes: dict = {}
    for k, m in enumerate(models):
        shapes.setdefault((m.b.shape, m.duration, together(m)), []).append(k)
    for ((n_states, _), duration, joined), which in shapes.items():
        decays = duration in ("exponential", "discrete")
        one = n_states if decays else n_states**2  # numbers of a pair that are held at once
        cells = 2 * BATCH if decays and n_states >= 10 else BATCH  # more models share a wave
        step = max(1, cells // (one * max(1, min(len(sequences), cells // one))))
        parts = list(padded(sequences, joined, max(1, cells // (min(step, len(which)) * one))))
        for first in range(0, len(which), step):
            part = which[first : first + step]
            for x in parts:
                out[np.ix_(x.order, part)] = _grid([models[k] for k in part], x, by_state if decays and len(part) * len(x.n) >= PAIRS else by_kernel).T
    return out


def together(m: Model) -> bool:
    """Whether events of one moment may be taken at once: nothing is reached within no time, so they share a state. Not with plain steps, or where a symbol is impossible and ends a sequence."""
    return m.duration != "none" and float(m.emission().min()) > 0


@dataclass
class Padded:
    """Sequences, those of most moments first. order: where each stood; n: its moments; tau, size: [moment, sequence] seconds before and events of each; at, of, sym: of each event, in the order of moments, which begin at first."""

    order: np.ndarray
    n: np.ndarray
    tau: np.ndarray
    size: np.ndarray
    at: np.ndarray
    of: np.ndarray
    sym: np.ndarray
    first: np.ndarray

    def going(self, k: int) -> int:
        """Sequences of more than k moments."""
        return int(np.searchsorted(-self.n, -k, side="left"))


def padded(sequences: list[tuple[np.ndarray, np.ndarray]], joined: bool, step: int, cells: int | None = None):
    """Padded parts of sequences, without empty ones. joined: events of one moment are one. A part has up to `step` sequences, and with cells, up to that many moments in all."""
    size = np.array([len(y) for _, y in sequences], np.int64)
    if not size.sum():
        return
    t, y = np.concatenate([np.asarray(t, float) for t, _ in sequences]), np.concatenate([np.asarray(y, np.int64) for _, y in sequences])
    start = np.cumsum(size) - size
    new = t > 0 if joined else np.ones(len(t), bool)
    new[start[size > 0]] = True
    upto = np.cumsum(new)
    at = upto - np.repeat(upto[np.minimum(start, len(t) - 1)], size)
    n = np.zeros(len(size), np.int64)
    n[size > 0] = at[(start + size - 1)[size > 0]] + 1
    order = np.argsort(-n, kind="stable")
    order = order[n[order] > 0]
    k = 0
    while k < len(order):
        longest = int(n[order[k]])
        part = order[k : k + (step if cells is None else max(1, min(step, cells // longest)))]
        k += len(part)
        rows = np.concatenate([np.arange(start[i], start[i] + size[i]) for i in part])
        of, a = np.repeat(np.arange(len(part)), size[part]), at[rows]
        tau = np.zeros((longest, len(part)))
        tau[a[new[rows]], of[new[rows]]] = t[rows[new[rows]]]
        tau[0] = 0
        by = np.argsort(a, kind="stable")
        count = np.bincount(a * len(part) + of, minlength=longest * len(part)).reshape(longest, len(part))
        yield Padded(part, n[part], tau, count, a[by], of[by], y[rows][by], np.concatenate([[0], np.cumsum(count.sum(axis=1))]))


def emissions(m: Model) -> np.ndarray:
    """[state, symbol]; the last column is of symbols outside the model."""
    return np.column_stack([m.emission(), np.full(m.n_states, max(m.bg / m.b.shape[1], FLOOR))])


def by_kernel(models: list[Model]):
    """A step of `_grid` by the whole kernel: for (scaled alpha, delays), where that moves to."""
    p, rate, duration = (*(np.stack([getattr(m, k) for m in models], axis=-1)[..., None] for k in ("p", "rate")), models[0].duration)
    rows = p.sum(axis=1)

    def step(a, tau):
        v = reached(duration, tau, rate)
        v *= p
        return np.einsum("ims,ijms->jms", a, v) + a * (rows - v.sum(axis=1))

    return step


#: Nodes of a wave: rates from one power of two to the next share so many exponentials; the error is some 5.8 to the power of -NODES, below a double's last digit.
NODES = 21
#: Pairs of models and sequences from which steps go by state.
PAIRS = 512


def weights_at(s: np.ndarray) -> np.ndarray:
    """[number, node]: what each node's value counts for between -1 and 1, by the polynomial through all nodes."""
    k = np.arange(NODES)
    off = s[:, None] - np.cos(np.pi * (k + 0.5) / NODES)
    hit = np.abs(off) < 1e-300
    off[hit] = 1
    w = (-1.0) ** k * np.sin(np.pi * (k + 0.5) / NODES) / off
    w /= w.sum(axis=1, keepdims=True)
    some = hit.any(axis=1)
    w[some] = hit[some]
    return w


def by_state(models: list[Model]):
    """The same where aims are reached exponentially: a state at a time, only for aims that some model has, and without an exp for each.

    1 - exp(-rate tau) between two powers of two of the rate is a polynomial of its values at a few rates (a wave), to the last digits and for any tau. So where many models' rates
    lie there, a step's moves are one product of their weights and the wave's values; the other rates have their own exp. What stays is the rest, as in by_kernel.
    """
    p, rate = (np.stack([getattr(m, k) for m in models], axis=-1) for k in ("p", "rate"))
    n, count, duration, rows = len(p), len(models), models[0].duration, p.sum(axis=1)[..., None]
    octave = np.floor(np.log2(np.maximum(rate, FLOOR)))
    kinds, size = np.unique(octave[p > 0], return_counts=True)
    waves = kinds[size >= 3 * NODES]
    nodes, exact = (1.5 + np.cos(np.pi * (np.arange(NODES) + 0.5) / NODES) / 2)[:, None], not together(models[0])
    aims = []
    for i in range(n):
        to = np.flatnonzero(p[i].any(axis=1))
        runs = np.split(to, np.flatnonzero(np.diff(to) > 1) + 1) if len(to) else []
        at = np.cumsum([0, *map(len, runs)])
        own, r, o = p[i, to].reshape(-1, 1), rate[i, to].reshape(-1, 1), octave[i, to].ravel()
        wave = np.searchsorted(waves, o)
        wave[~np.isin(o, waves)] = len(waves)  # without one
        order = np.argsort(wave, kind="stable")
        ends = np.searchsorted(wave[order], np.arange(len(waves) + 2))
        parts = []
        for k in np.flatnonzero(np.diff(ends)):
            mine, rows_of = order[ends[k] : ends[k + 1]], slice(ends[k], ends[k + 1])
            if k < len(waves):
                parts.append((rows_of, slice(k * NODES, (k + 1) * NODES), own[mine] * weights_at((r[mine, 0] / 2.0 ** waves[k] - 1.5) * 2)))
            else:
                parts.append((rows_of, None, (own[mine], r[mine], np.column_stack([np.log(np.maximum(own[mine], FLOOR)), -r[mine]]))))
        back = None if len(parts) < 2 else np.argsort(order)
        aims.append((len(to), parts, back, [(slice(x[0], x[-1] + 1), slice(b, c)) for x, b, c in zip(runs, at[:-1], at[1:])]))

    def rise(tau):
        """1 - exp(-rate tau) at the nodes of all waves; from one power of two to the next, x becomes x (2 - x)."""
        out = np.empty((len(waves), NODES, len(tau)))
        for k, o in enumerate(waves):
            if k and o - waves[k - 1] <= 8:
                np.multiply(out[k - 1], 2 - out[k - 1], out=out[k])
                for _ in range(int(o - waves[k - 1]) - 1):
                    out[k] *= 2 - out[k]
            else:
                out[k] = one_less_exp(nodes * (tau * 2.0**o))
        return out.reshape(-1, len(tau))

    def step(a, tau):
        tau = np.ceil(tau) if duration == "discrete" else tau
        risen, both, out = rise(tau), np.stack([np.ones(len(tau)), tau]), a * rows
        for i, (k, parts, back, runs) in enumerate(aims):
            if k:
                move = np.empty((k * count, len(tau)))
                for of, wave, how in parts:
                    mine = move[of]
                    if wave is not None:
                        np.matmul(how, risen[wave], out=mine)
                    elif exact:
                        np.multiply(one_less_exp(how[1] * tau), how[0], out=mine)
                    else:  # an error of the last digit of the aim, which counts for no more than the least emission of a symbol lets it
                        np.matmul(how[2], both, out=mine)
                        np.exp(mine, out=mine)
                        np.subtract(how[0], mine, out=mine)
                move = (move if back is None else move.take(back, axis=0)).reshape(k, count, len(tau))
                move *= a[i]
                for to, of in runs:
                    out[to] += move[of]
                for x in move:
                    out[i] -= x
        return np.maximum(out, 0, out=out)

    return step


def _grid(models: list[Model], x: Padded, moves) -> np.ndarray:
    """[model, sequence]. Arrays are [state, (state,) model, sequence], so sums over states add long rows. moves: by_kernel or by_state."""
    first = models[0]
    n_symbols, count = first.b.shape[1], len(models)
    pi = np.stack([m.pi for m in models], axis=-1)[..., None]
    table = np.stack([emissions(m) for m in models], axis=1)  # [state, model, symbol]
    rows, step, logs = np.stack([m.p.sum(axis=1) for m in models], axis=-1)[..., None], moves(models), None
    sym = codes_in(x, n_symbols)
    total, a = np.zeros((count, len(x.n))), np.repeat(pi, len(x.n), axis=2)
    # scales of so many moments have a product that no symbol makes too small for a double; one log for all
    some_moments = int(np.clip(250 / -np.log10(np.clip(table.min(), FLOOR, 0.1)), 1, 32))
    product, held = np.ones_like(total), 0
    for k in range(len(x.tau)):
        going = x.going(k)
        a = a[:, :, :going]
        if k:
            # nothing is reached at once, so events of one moment only stay
            some = np.arange(going) if first.duration == "none" else np.flatnonzero(x.tau[k, :going])
            if len(some) == going:
                a = step(a, x.tau[k, :going])
            else:
                moved, a = a[:, :, some], a * rows
                if len(some):
                    a[:, :, some] = step(moved, x.tau[k, some])
        mine, of = sym[x.first[k] : x.first[k + 1]], x.of[x.first[k] : x.first[k + 1]]
        if single := len(mine) == going:  # one event each
            by = np.empty(going, np.int64)
            by[of] = mine
            a = a * np.take(table, by, axis=2)
        else:
            logs = np.log(table) if logs is None else logs
            kinds, column = np.unique(mine, return_inverse=True)
            n = np.bincount(of * len(kinds) + column, minlength=going * len(kinds)).reshape(going, len(kinds))
            e = logs[:, :, kinds] @ n.T.astype(float)
            top = e.max(axis=0)
            a = a * np.exp(e - top)
            total[:, :going] += top
        scale = np.maximum(a.sum(axis=0), FLOOR)
        if single:
            product[:, :going] *= scale
            held += 1
        else:
            total[:, :going] += np.log(scale)
        if held == some_moments or (held and k + 1 == len(x.tau)):
            total += np.log(product)
            product[:], held = 1, 0
        a /= scale
    return total


def log_likelihood_logs(m: Model, tau, sym) -> float:
    """The same in logs throughout: the reference for numeric stability."""
    if len(sym) == 0:
        return 0.0
    with np.errstate(divide="ignore"):
        e, v = np.log(emitted(m, np.asarray(sym))), np.log(m.kernel(np.asarray(tau, float)[1:])) if len(sym) > 1 else None
        a = np.log(m.pi) + e[0]
        for k in range(1, len(sym)):
            t = a[:, None] + v[k - 1]
            top = t.max(axis=0)
            a = np.where(np.isfinite(top), top + np.log(np.exp(t - np.where(np.isfinite(top), top, 0)).sum(axis=0)), -np.inf) + e[k]
        top = a.max()
        return float(top + np.log(np.exp(a - top).sum()))


def expectations(m: Model, tau: np.ndarray, sym: np.ndarray) -> dict:
    """What one sequence adds to the sums of an EM round."""
    n, s = m.n_states, m.b.shape[1]
    alpha, scale, v = forward(m, tau, sym)
    e = emitted(m, sym)
    beta = np.ones((len(sym), n))
    for k in range(len(sym) - 2, -1, -1):
        beta[k] = v[k] @ (e[k + 1] * beta[k + 1]) / scale[k + 1]
    gamma = alpha * beta
    gamma /= np.maximum(gamma.sum(axis=1, keepdims=True), FLOOR)
    own = (1 - m.bg) * m.b[:, np.clip(sym, 0, s - 1)].T / np.maximum(e, FLOOR)  # share of the state's own emission
    b = np.zeros((n, s))
    np.add.at(b.T, np.clip(sym, 0, s - 1), gamma * own)
    out = {"loglik": float(np.log(scale).sum()), "pi": gamma[0], "b": b, "p": np.zeros((n, n)), "moves": [], "stays": []}
    if len(sym) > 1:
        g = m.reach(tau[1:])
        flow = alpha[:-1, :, None] * (e[1:] * beta[1:])[:, None, :] / scale[1:, None, None]
        move = flow * m.p * g  # aimed for j and there
        at = np.arange(n)
        stay = flow[:, at, at][:, :, None] * m.p * (1 - g)  # aimed for j, still at i
        out["p"] = (move + stay).sum(axis=0)
        out["moves"], out["stays"] = move, stay
    return out


def stacked(models: list[Model]) -> tuple[np.ndarray, ...]:
    """(pi, p, rate, emission, the states' own share of it) of models of a shape, the model last."""
    pi, p, rate = (np.stack([getattr(m, k) for m in models], axis=-1) for k in ("pi", "p", "rate"))
    em = np.stack([emissions(m) for m in models], axis=-1)
    own = np.stack([np.column_stack([(1 - m.bg) * m.b, np.zeros(m.n_states)]) for m in models], axis=-1)
    return pi, p, rate, em, own / np.maximum(em, FLOOR)


def ahead_of(model: tuple[np.ndarray, ...], duration: str, x: Padded) -> tuple[np.ndarray, ...]:
    """(emissions over their largest, logs of that, moves, stays by aim, stays, scaled alpha, scales) of many sequences: `forward` at once. model: of `stacked`, one for all sequences or one for each."""
    pi, p, rate, em, _ = model
    n, s, (longest, count) = len(pi), em.shape[1] - 1, x.tau.shape
    sym, whose = codes_in(x, s), models_in(x, em)
    cell = x.at * count + x.of
    with np.errstate(divide="ignore"):
        log_em = np.log(em)
    e = np.stack([np.bincount(cell, log_em[i, sym, whose], longest * count).reshape(longest, count) for i in range(n)], axis=1)
    top = e.max(axis=1)
    top[~np.isfinite(top)] = 0
    e = np.exp(e - top[:, None])
    g = reached(duration, x.tau[1:, None, None], rate[None])
    v = p * g
    left = p - v  # aimed for j, still at i
    stay = left.sum(axis=2)
    alpha, scale = np.zeros((longest, n, count)), np.ones((longest, count))
    for k in range(longest):
        go = x.going(k)
        if k:
            a = alpha[k - 1, :, :go]
            a = (a[:, None] * v[k - 1, :, :, :go]).sum(axis=0) + a * stay[k - 1, :, :go]
        else:
            a = pi if pi.shape[1] > 1 else np.repeat(pi, go, axis=1)
        a = a * e[k, :, :go]
        scale[k, :go] = np.maximum(a.sum(axis=0), FLOOR)
        alpha[k, :, :go] = a / scale[k, :go]
    return e, top, v, left, stay, alpha, scale


def codes_in(x: Padded, n_symbols: int) -> np.ndarray:
    return np.where((x.sym >= 0) & (x.sym < n_symbols), x.sym, n_symbols)


def models_in(x: Padded, em: np.ndarray) -> np.ndarray:
    return x.of if em.shape[2] > 1 else np.zeros(len(x.of), np.int64)


def logs_of(x: Padded, top: np.ndarray, scale: np.ndarray) -> np.ndarray:
    return (np.log(scale) + np.where(x.size > 0, top, 0)).sum(axis=0)


def own_log_likelihoods(models: list[Model], sequences: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Log-likelihood of each sequence under the model at its place, many at once."""
    out, kinds = np.zeros(len(sequences)), {}
    for k, m in enumerate(models):
        kinds.setdefault((m.b.shape, m.duration, together(m)), []).append(k)
    for ((n_states, _), duration, joined), which in kinds.items():
        for x in padded([sequences[k] for k in which], joined, len(which), max(1, TRAINED // n_states**2)):
            mine = [which[k] for k in x.order]
            _, top, *_, scale = ahead_of(stacked([models[k] for k in mine]), duration, x)
            out[mine] = logs_of(x, top, scale)
    return out


def expected(model: tuple[np.ndarray, ...], duration: str, x: Padded) -> dict:
    """What each of many sequences adds to the sums of an EM round, the sequence last: `expectations` at once. model: of `stacked`, one for all sequences or one for each."""
    p, em, own = model[1], model[3], model[4]
    n, s, (longest, count) = len(p), em.shape[1] - 1, x.tau.shape
    sym, whose = codes_in(x, s), models_in(x, em)
    e, top, v, left, stay, alpha, scale = ahead_of(model, duration, x)
    beta, ahead = np.ones((longest, n, count)), np.zeros((longest, n, count))
    for k in range(longest - 1, 0, -1):
        go = x.going(k)
        y = e[k, :, :go] * beta[k, :, :go] / scale[k, :go]
        beta[k - 1, :, :go] = (v[k - 1, :, :, :go] * y).sum(axis=1) + stay[k - 1, :, :go] * y
        ahead[k, :, :go] = y
    gamma = alpha * beta
    gamma /= np.maximum(gamma.sum(axis=1, keepdims=True), FLOOR)
    b = np.stack([np.bincount(sym * count + x.of, gamma[:, i][x.at, x.of] * own[i, sym, whose], (s + 1) * count).reshape(s + 1, count)[:s] for i in range(n)])
    moves = alpha[:-1, :, None] * ahead[1:, None] * v
    stays = (alpha[:-1] * ahead[1:])[:, :, None] * left
    more = (np.maximum(x.size - 1, 0)[:, None] * gamma).sum(axis=0)  # events at a moment after its first: no time to go
    return {
        "loglik": logs_of(x, top, scale), "pi": gamma[0], "b": b, "p": moves.sum(axis=0) + stays.sum(axis=0) + more[:, None] * p,
        "moves": moves, "idle": (stays * x.tau[1:, None, None]).sum(axis=0),
    }


def train_all(sequences: list[tuple[np.ndarray, np.ndarray]], n_states: int, n_symbols: int, iters: int = 10, seeds=(), **how) -> list[Model]:
    """`train` of a model for each sequence, from its own seed, many at once."""
    mean = [float(np.mean(t[1:])) if len(t) > 1 else 60.0 for t, _ in sequences]
    models = [init(n_states, n_symbols, seed, m or 60.0, **how) for seed, m in zip(seeds, mean)]
    if not models or not iters:
        return models
    duration = models[0].duration
    for x in padded(sequences, together(models[0]), len(sequences), max(1, TRAINED // n_states**2)):
        mine = [models[k] for k in x.order]
        last, live = np.full(len(mine), -np.inf), np.ones(len(mine), bool)
        b = np.stack([m.b for m in mine], axis=-1)
        pi, p, rate, em, own = stacked(mine)
        bg, q = mine[0].bg, mine[0].emission() - (1 - mine[0].bg) * mine[0].b
        for _ in range(iters):
            got = expected((pi, p, rate, em, own), duration, x)
            live &= ~(got["loglik"] - last < 1e-7 * np.maximum(1.0, np.abs(got["loglik"])))
            if not live.any():
                break
            last = np.where(live, got["loglik"], last)
            new = got["pi"] / got["pi"].sum(axis=0), shares(got["p"], p), shares(got["b"], b), rate
            if duration == "exponential" and len(x.tau) > 1:
                new = *new[:3], fit_rates_all(rate, x.tau[1:], got["moves"], got["idle"])
            pi, p, b, rate = (np.where(live, now, old) for now, old in zip(new, (pi, p, b, rate)))
            em = np.concatenate([(1 - bg) * b + q[..., None], em[:, -1:]], axis=1)
            own = np.concatenate([(1 - bg) * b, np.zeros_like(em[:, -1:])], axis=1) / np.maximum(em, FLOOR)
        for k, i in enumerate(x.order):
            m = models[i]
            models[i] = Model(pi[:, k], p[..., k], rate[..., k], b[..., k], m.bg, m.q, m.duration)
    return models


def shares(sums: np.ndarray, old: np.ndarray) -> np.ndarray:
    """sums as shares of their row, or the old ones where nothing was seen."""
    rows = sums.sum(axis=1, keepdims=True)
    return np.where(rows > 1e-12, sums / np.maximum(rows, FLOOR), old)


def fit_rates(rate: np.ndarray, tau: np.ndarray, move: np.ndarray, stay: np.ndarray) -> np.ndarray:
    """Rates that maximise sum move log(1 - exp(-r tau)) - stay r tau."""
    return fit_rates_all(rate[..., None], tau[:, None], move[..., None], (stay * tau[:, None, None]).sum(axis=0)[..., None])[..., 0]


def fit_rates_all(rate: np.ndarray, tau: np.ndarray, move: np.ndarray, idle: np.ndarray) -> np.ndarray:
    """fit_rates of many sequences: rate, idle [state, state, sequence], tau [step, sequence], move [step, state, state, sequence]; idle: sum stay tau.

    At the root, sum move tau / (exp(r tau) - 1) equals the idle time. In logs this falls ever faster with log r, so Newton's steps come down on the root from any start above it. The few
    that do not settle are halved to.
    """
    n = rate.shape[0] * rate.shape[1]
    some = np.flatnonzero(tau.any(axis=1))  # others add nothing
    if not len(some):
        return rate
    flat = move[some].reshape(len(some), -1)
    t, idle = np.tile(tau[some], (1, n)), idle.ravel()
    flat, t = np.where(t > 0, flat, 0.0), np.where(t > 0, t, 1.0)
    at = np.flatnonzero((flat.sum(axis=0) > 1e-12) & (idle > 1e-12))
    if not len(at):
        return rate
    found = rate.ravel().copy()
    found[at] = _roots(t[:, at], flat[:, at], idle[at])
    return found.reshape(rate.shape)


def _roots(t: np.ndarray, move: np.ndarray, idle: np.ndarray) -> np.ndarray:
    """The rate of each column."""
    least, most = np.log(1e-9), np.log(1e6)
    m, u, off = move * t, np.zeros(len(idle)), np.full(len(idle), np.inf)
    with np.errstate(all="ignore"):
        nearest = np.where(move > 0, t, np.inf).min(axis=0)
        above = np.minimum(move.sum(axis=0) / idle, np.log1p(m.sum(axis=0) / idle) / nearest)  # no root is larger
        u, at, tt = np.clip(np.log(above), least, most), np.arange(len(idle)), t
        for _ in range(40):
            r, old = np.exp(u[at]), u[at]
            g = one_less_exp(r * tt)
            q = (1 - g) / g
            x = m * q
            value = x.sum(axis=0)
            slope = (x * tt * (1 + q)).sum(axis=0) * r
            u[at] = np.clip(old + (np.log(value) - np.log(idle[at])) * value / slope, least, most)
            off[at] = np.abs(u[at] - old)
            go = ~(off[at] < 1e-13 * np.maximum(1, np.abs(old))) & np.isfinite(u[at])
            if not go.any():
                break
            if go.mean() < 0.7:
                at, tt, m = at[go], tt[:, go], m[:, go]
    found = np.exp(u)
    close = np.flatnonzero(~np.isfinite(found) | ~(off < 1e-9))
    if len(close):
        found[close] = _halved(t[:, close], move[:, close], idle[close])
    return found


def _halved(t: np.ndarray, move: np.ndarray, idle: np.ndarray) -> np.ndarray:
    low, high = np.full(idle.shape, np.log(1e-9)), np.full(idle.shape, np.log(1e6))
    for _ in range(50):
        mid = (low + high) / 2
        x = np.minimum(np.exp(mid) * t, 700)
        up = (move * t / np.maximum(np.expm1(x), FLOOR)).sum(axis=0) > idle
        low, high = np.where(up, mid, low), np.where(up, high, mid)
    return np.exp((low + high) / 2)


def em_step(m: Model, sequences: list[tuple[np.ndarray, np.ndarray]]) -> tuple[Model, float]:
    """One round over (tau, sym) sequences; the likelihood before it."""
    stats = [expectations(m, t, s) for t, s in sequences if len(s)]
    if not stats:
        return m, 0.0
    total = sum(x["loglik"] for x in stats)
    pi = sum(x["pi"] for x in stats)
    p = sum(x["p"] for x in stats)
    b = sum(x["b"] for x in stats)
    moved = [(t[1:], x["moves"], x["stays"]) for (t, s), x in zip([y for y in sequences if len(y[1])], stats) if len(s) > 1]
    rate = m.rate
    if moved and m.duration == "exponential":
        rate = fit_rates(m.rate, *(np.concatenate([y[k] for y in moved]) for k in range(3)))
    rows = p.sum(axis=1, keepdims=True)
    own = b.sum(axis=1, keepdims=True)
    return Model(pi / pi.sum(), np.where(rows > 1e-12, p / np.maximum(rows, FLOOR), m.p), rate, np.where(own > 1e-12, b / np.maximum(own, FLOOR), m.b), m.bg, m.q, m.duration), total


def train(sequences, n_states: int, n_symbols: int, iters: int = 10, seed=0, **how) -> Model:
    delays = np.concatenate([t[1:] for t, _ in sequences if len(t) > 1] or [np.array([60.0])])
    m = init(n_states, n_symbols, seed, float(np.mean(delays)) or 60.0, **how)
    last = -np.inf
    for _ in range(iters):
        new, before = em_step(m, sequences)
        if before - last < 1e-7 * max(1.0, abs(before)):
            break
        m, last = new, before
    return m


def min_states(mean_len: float) -> int:
    """A model has about N squared transitions, so N should exceed the root of the mean sequence length."""
    return int(np.ceil(np.sqrt(mean_len)))


MODEL = "model_id long, n_states int, n_symbols int, pi array<double>, p array<double>, rate array<double>, b array<double>, bg double, q array<double>, duration string"
MODEL_NAMES = [x.split()[0] for x in MODEL.split(", ")]
MODEL_ARROW = [{"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "string": pa.string()}.get(x.split()[1], pa.list_(pa.float64())) for x in MODEL.split(", ")]


def to_row(model_id: int, m: Model) -> tuple:
    return (int(model_id), m.n_states, m.b.shape[1], m.pi.tolist(), m.p.ravel().tolist(), m.rate.ravel().tolist(), m.b.ravel().tolist(), float(m.bg), None if m.q is None else [float(x) for x in m.q], m.duration)


def from_row(r) -> Model:
    n, s = int(r["n_states"]), int(r["n_symbols"])
    a = lambda k, shape: np.asarray(r[k], float).reshape(shape)
    return Model(a("pi", n), a("p", (n, n)), a("rate", (n, n)), a("b", (n, s)), float(r["bg"]), None if r["q"] is None else a("q", s), str(r["duration"]))


def arrays_of(events) -> tuple[np.ndarray, np.ndarray]:
    """(seconds before each event, codes) of a packed sequence."""
    t = np.array([e["ts_us"] for e in events], float) / 1e6
    return np.diff(t, prepend=t[:1]), np.array([e["code"] for e in events], np.int64)


def flat(column) -> tuple[np.ndarray, pa.Array]:
    """(where the list of each row begins and ends, all elements) of an Arrow list column."""
    sizes = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False)
    return np.concatenate([[0], np.cumsum(sizes, dtype=np.int64)]), column.flatten()


def sequences_of(column) -> list[tuple[np.ndarray, np.ndarray]]:
    """arrays_of each row of an Arrow column of packed sequences, without a Python object an event."""
    ends, x = flat(column)
    t, code = (pc.struct_field(x, k).to_numpy(zero_copy_only=False) for k in ("ts_us", "code"))
    seconds = t.astype(float) / 1e6
    return [(np.diff(seconds[a:b], prepend=seconds[a : a + 1]), code[a:b].astype(np.int64)) for a, b in zip(ends[:-1], ends[1:])]


def models_of(column) -> list[Model]:
    """Models of an Arrow column of structs with the fields of MODEL."""
    one = {k: pc.struct_field(column, k).to_pylist() for k in ("n_states", "n_symbols", "bg", "duration")}
    many = {k: flat(pc.struct_field(column, k)) for k in ("pi", "p", "rate", "b", "q")}
    no_q = pc.struct_field(column, "q").is_null().to_numpy(zero_copy_only=False)
    many = {k: (ends, x.to_numpy(zero_copy_only=False).astype(float)) for k, (ends, x) in many.items()}
    out = []
    for i, (n, s) in enumerate(zip(one["n_states"], one["n_symbols"])):
        pi, p, rate, b, q = (x[ends[i] : ends[i + 1]] for ends, x in many.values())
        out.append(Model(pi, p.reshape(n, n), rate.reshape(n, n), b.reshape(n, s), one["bg"][i], None if no_q[i] else q, one["duration"][i]))
    return out


def coded(packed_input: DataFrame, codes: DataFrame) -> DataFrame:
    """seq_id, events (ts_us, event_id, code) of sequences in long form. Symbols outside the codebook have code -1."""
    c = packed_input.where("event_id is not null").join(F.broadcast(codes), "sym", "left")
    events = F.sort_array(F.collect_list(F.struct("ts_us", "event_id", F.coalesce("code", F.lit(-1)).alias("code"))))
    keep = [k for k in ("group_id", "label") if k in packed_input.columns]
    return c.groupBy("seq_id", *keep).agg(events.alias("events"))


def train_each(packed: DataFrame, n_states: int, n_symbols: int, iters: int = 10, **how) -> DataFrame:
    """A small model for each packed sequence (seq_id, events); sequences are dealt to all cores."""

    def run(batches):
        for batch in batches:
            ids = batch["seq_id"].to_pylist()
            rows = [to_row(i, m) for i, m in zip(ids, train_all(sequences_of(batch["events"]), n_states, n_symbols, iters, ids, **how))]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, kind) for x, kind in zip(zip(*rows), MODEL_ARROW)], MODEL_NAMES)

    return spread(packed.select("seq_id", "events"), "seq_id").mapInArrow(run, MODEL)


def train_gains(packed: DataFrame, n_states: int, n_symbols: int, iters: int = 10, **how) -> DataFrame:
    """seq_id, untrained, trained: log-likelihood of each packed sequence under its model of train_each before the first round and after the last. One pass, without a table of models."""

    def run(batches):
        for batch in batches:
            data, ids = sequences_of(batch["events"]), batch["seq_id"].to_pylist()
            both = [own_log_likelihoods(train_all(data, n_states, n_symbols, k, ids, **how), data) for k in (0, iters)]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *map(pa.array, both)], ["seq_id", "untrained", "trained"])

    return spread(packed.select("seq_id", "events"), "seq_id").mapInArrow(run, "seq_id long, untrained double, trained double")


SUMS = "g long, k int, v double"


def models_by_group(rows: dict) -> dict[int, Model]:
    return {g: from_row(dict(zip(MODEL_NAMES, r))) for g, r in rows.items()}


def sums_of(m: Model, sequences: list[tuple[np.ndarray, np.ndarray]], grid: np.ndarray, weights: np.ndarray | None = None) -> np.ndarray | None:
    """What sequences, each that many times, add to the sums of a round of train_groups: likelihood, starts, moves, emissions, moves by delay, idle times."""
    total, shared, n = None, stacked([m]), m.n_states
    for x in padded(sequences, together(m), len(sequences), max(1, TRAINED // n**2)):
        got, w = expected(shared, m.duration, x), np.ones(len(x.n)) if weights is None else weights[x.order].astype(float)
        at = np.clip(np.searchsorted(grid, x.tau[1:]), 0, len(grid) - 1).ravel()
        moves = got["moves"] * w
        h = np.stack([np.bincount(at, moves[:, i, j].ravel(), len(grid)) for i in range(n) for j in range(n)], axis=1)
        parts = np.concatenate([[got["loglik"] @ w], got["pi"] @ w, (got["p"] @ w).ravel(), (got["b"] @ w).ravel(), h.ravel(), (got["idle"] @ w).ravel()])
        total = parts if total is None else total + parts
    return total


def sum_rows(total: dict):
    """SUMS of {group: sums}."""
    for g, flat in total.items():
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(flat), g, np.int64)), pa.array(np.arange(len(flat), dtype=np.int32)), pa.array(flat)], ["g", "k", "v"])


def train_groups(packed: DataFrame, n_states: int, n_symbols: int, iters: int = 10, group: str = "group_id", more=None, **how) -> DataFrame:
    """One model per group by data-parallel EM: partitions send sums, the driver updates parameters, and these are broadcast again.

    Rates are updated from moments that add up (expected moves and idle times per state pair), one gradient-free step a round.
    more: one more group that is not packed (slabs.Normal). It has a model even if no sequence is in it (bans around failures may cover all training time): the one that training starts from.
    """
    spark, packed = packed.sparkSession, stored(packed.select(group, "events"), "em")  # read in every round
    groups = sorted({r[0] for r in packed.select(group).distinct().collect()} | ({more.group} if more is not None else set()))
    steps = F.greatest(F.size("events") - 1, F.lit(1))
    delay, n = packed.where("size(events) > 0").agg(F.sum(F.element_at("events", -1)["ts_us"] - F.element_at("events", 1)["ts_us"]), F.sum(steps)).first()
    delay, n = (delay or 0) + (more.delay_us if more is not None else 0), (n or 0) + (more.steps if more is not None else 0)
    mean = ((delay / n if n else 0) or 60e6) / 1e6
    models = {g: init(n_states, n_symbols, f"group{g}", mean, **how) for g in groups}
    grid = np.geomspace(1e-3, 1e6, 46)  # rate times mean delay is found on sums over a grid of delays
    for _ in range(iters):
        shared = spark.sparkContext.broadcast({g: to_row(0, m) for g, m in models.items()})

        def sums(batches, shared=shared):
            now, total = models_by_group(shared.value), {}
            for batch in batches:
                data, of = sequences_of(batch["events"]), batch[group].to_numpy(zero_copy_only=False)
                for g in np.unique(of):
                    got = sums_of(now[g], [data[k] for k in np.flatnonzero(of == g)], grid)
                    if got is not None:
                        total[g] = total[g] + got if g in total else got
            yield from sum_rows(total)

        got = packed.select(F.col(group).cast("long").alias(group), "events").mapInArrow(sums, SUMS)
        if more is not None:
            got = got.union(more.sums(shared, grid))
        flat: dict = {}
        for r in got.groupBy("g", "k").agg(F.sum("v").alias("v")).collect():  # parameters of all groups: independent of the number of sequences
            flat.setdefault(r["g"], {})[r["k"]] = r["v"]
        for g in flat:
            m, n, s = models[g], n_states, n_symbols
            v = np.array([flat[g][k] for k in range(len(flat[g]))])
            cut = np.cumsum([1, n, n * n, n * s, len(grid) * n * n])
            _, pi, p, b, h, idle = np.split(v, cut)
            p, b, h, idle = p.reshape(n, n), b.reshape(n, s), h.reshape(len(grid), n, n), idle.reshape(n, n)
            rate = fit_rates(m.rate, np.append(grid, 1.0), np.concatenate([h, np.zeros((1, n, n))]), np.concatenate([np.zeros_like(h), idle[None]])) if m.duration == "exponential" else m.rate
            models[g] = Model(pi / pi.sum(), shares(p, m.p), rate, shares(b, m.b), m.bg, m.q, m.duration)
    return spark.createDataFrame([to_row(g, m) for g, m in models.items()], MODEL)


def score(packed: DataFrame, models: DataFrame, key: str = "seq_id") -> DataFrame:
    """key, model_id, loglik of every packed sequence under every model; the models (a bounded table) are broadcast."""
    rows = [r.asDict() for r in models.collect()]
    shared = packed.sparkSession.sparkContext.broadcast(rows)
    kind = packed.schema[key].dataType.simpleString()

    def run(batches):
        now = [(r["model_id"], from_row(r)) for r in shared.value]
        for pdf in batches:
            data = [arrays_of(e) for e in pdf["events"]]
            for i, m in now if data else ():
                yield pd.DataFrame({key: pdf[key], "model_id": i, "loglik": log_likelihoods(m, data)})

    return packed.select(key, "events").mapInPandas(run, f"{key} {kind}, model_id long, loglik double")


def own_likelihoods(packed: DataFrame, models: dict[str, DataFrame], key: str = "seq_id") -> DataFrame:
    """seq_id, model_id and, by the name of each table of models, the log-likelihood of each packed sequence under the one model that its key names."""

    def run(batches):
        for batch in batches:
            data, got = sequences_of(batch["events"]), [batch["seq_id"], batch["model_id"]]
            for name in models_named:
                got.append(pa.array(own_log_likelihoods(models_of(batch[name]), data), pa.float64()))
            yield pa.RecordBatch.from_arrays(got, ["seq_id", "model_id", *models_named])

    models_named, both = list(models), packed.select("seq_id", F.col(key).cast("long").alias("model_id"), "events")
    for name, m in models.items():
        both = both.join(m.select("model_id", F.struct(*m.columns).alias(name)), "model_id")
    return spread(both.select("seq_id", "model_id", "events", *models), "seq_id").mapInArrow(run, "seq_id long, model_id long, " + ", ".join(f"`{k}` double" for k in models))


def own_likelihood(packed: DataFrame, models: DataFrame, key: str = "seq_id") -> DataFrame:
    """seq_id, model_id, loglik: own_likelihoods for one table of models."""
    return own_likelihoods(packed, {"loglik": models}, key)


def score_sql(packed: DataFrame, m: Model) -> DataFrame:
    """seq_id, loglik by Spark's own array functions, for models of a few states with exponential durations."""
    n, em = m.n_states, m.emission()
    table = F.array(*[F.array(*[F.lit(float(x)) for x in em[:, o]]) for o in range(em.shape[1])])
    zero = F.struct(F.array(*[F.lit(float(x)) for x in m.pi]).alias("a"), F.lit(0.0).alias("ll"), F.lit(None).cast("long").alias("t"))

    def step(acc, e):
        tau = (e["ts_us"] - acc["t"]) / 1e6
        g = lambda i, j: -F.expm1(-tau * float(m.rate[i, j]))
        to = []
        for j in range(n):
            v = sum((F.element_at(acc["a"], i + 1) * float(m.p[i, j]) * g(i, j) for i in range(n) if m.p[i, j] > 0), F.lit(0.0))
            stay = sum((float(m.p[j, k]) * (1 - g(j, k)) for k in range(n) if m.p[j, k] > 0), F.lit(0.0))
            to.append(F.when(acc["t"].isNull(), F.element_at(acc["a"], j + 1)).otherwise(v + F.element_at(acc["a"], j + 1) * stay) * F.element_at(F.element_at(table, e["code"].cast("int") + 1), j + 1))
        total = sum(to[1:], to[0])
        return F.struct(F.array(*[x / total for x in to]).alias("a"), (acc["ll"] + F.log(total)).alias("ll"), e["ts_us"].alias("t"))

    return packed.select("seq_id", F.aggregate("events", zero, step)["ll"].alias("loglik"))
