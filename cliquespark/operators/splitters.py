"""Local vertex-set splitters: pair-swap bisection, spectral k-way, multilevel k-way, description-length clusters; no Spark in here."""

from __future__ import annotations

import numpy as np


def swap_bisection(a: np.ndarray, seed: int = 0, passes: int = 8) -> np.ndarray:
    """Sides (0/1) of near-equal halves with few crossing edges: rounds of pairwise swaps, each round kept up to its best prefix."""
    n = len(a)
    side = np.zeros(n, np.int64)
    side[np.random.default_rng(seed).permutation(n)[n // 2:]] = 1
    for _ in range(passes):
        trial, free = side.copy(), np.ones(n, bool)
        sign = np.where(trial[:, None] == trial[None, :], -1, 1)
        gain = (a * sign).sum(axis=1)
        total, best, best_at, moves = 0, 0, 0, []
        for _ in range(n // 2):
            left, right = np.flatnonzero(free & (trial == 0)), np.flatnonzero(free & (trial == 1))
            if not len(left) or not len(right):
                break
            # an edge between the two takes 2 off their gains, so no vertex more than 2 below its side's best is in the best pair
            x, y = (own[gain[own] >= gain[own].max() - 2] for own in (left, right))
            x, y = x[np.argsort(-gain[x], kind="stable")], y[np.argsort(-gain[y], kind="stable")]
            both = gain[x][:, None] + gain[y][None, :] - 2 * a[np.ix_(x, y)]
            i, j = np.unravel_index(both.argmax(), both.shape)
            u, v = int(x[i]), int(y[j])
            total += int(both[i, j])
            moves.append((u, v))
            free[[u, v]] = False
            for w, other in ((u, 1), (v, 0)):
                gain += np.where(trial == trial[w], 2, -2) * a[w]
                trial[w] = other
            if total > best:
                best, best_at = total, len(moves)
        if best <= 0:
            break
        for u, v in moves[:best_at]:
            side[u], side[v] = 1, 0
    return side


def spectral_parts(a: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """k near-equal parts (k a power of two) by median cuts along eigenvectors of the normalised Laplacian."""
    n = len(a)
    scale = 1 / np.sqrt(np.maximum(a.sum(axis=1), 1))
    _, vectors = np.linalg.eigh(np.eye(n) - scale[:, None] * a * scale[None, :])
    part = np.zeros(n, np.int64)
    for step in range(k.bit_length() - 1):
        axis = vectors[:, min(step + 1, n - 1)]
        for p in range(1 << step):
            own = np.flatnonzero(part == p)
            ranked = own[np.lexsort((own, axis[own]))]
            part[ranked[len(own) // 2:]] += 1 << step
    return part


def multilevel_parts(a: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """k parts by heavy-edge coarsening, a spectral cut of the coarse graph and greedy refinement on the way back."""
    n, weights, levels = len(a), a.astype(float), []
    mass = np.ones(n)
    while len(weights) > max(4 * k, 64):
        m = len(weights)
        match = -np.ones(m, np.int64)
        for v in np.random.default_rng([seed, m]).permutation(m):
            if match[v] < 0:
                row = np.where(match < 0, weights[v], -1)
                row[v] = -1
                w = int(row.argmax())
                match[v] = match[w if row[w] > 0 else v] = min(v, w) if row[w] > 0 else v
        _, to = np.unique(match, return_inverse=True)
        if to.max() + 1 > 0.95 * m:
            break
        join = np.zeros((m, to.max() + 1))
        join[np.arange(m), to] = 1
        levels.append((weights, mass, to))
        weights, mass = join.T @ weights @ join, join.T @ mass
        np.fill_diagonal(weights, 0)
    part = spectral_parts((weights > 0).astype(np.int64), k, seed)
    for fine, own_mass, to in reversed(levels):
        part = part[to]
        load = np.bincount(part, weights=own_mass, minlength=k)
        for v in range(len(fine)):
            pull = np.bincount(part, weights=fine[v], minlength=k)
            pull[load + own_mass[v] > 1.1 * own_mass.sum() / k + own_mass.max()] = -1
            pull[part[v]] += 1e-9 + max(0, -pull[part[v]])
            new = int(pull.argmax())
            load[part[v]] -= own_mass[v]
            load[new] += own_mass[v]
            part[v] = new
    return part


def _entropy(ones: np.ndarray, cells: np.ndarray) -> np.ndarray:
    p = np.divide(ones, cells, out=np.zeros_like(ones, dtype=float), where=cells > 0)
    q = 1 - p
    return -cells * (np.where(p > 0, p * np.log2(np.maximum(p, 1e-300)), 0) + np.where(q > 0, q * np.log2(np.maximum(q, 1e-300)), 0))


def description_bits(a: np.ndarray, part: np.ndarray) -> float:
    """Bits that describe the blocked matrix: group sizes and, per block, its count of ones and their places."""
    n, k = len(a), int(part.max()) + 1 if len(part) else 0
    onehot = np.eye(k)[part]
    ones, sizes = onehot.T @ a @ onehot, onehot.sum(axis=0)
    cells = np.outer(sizes, sizes)
    return float(_entropy(ones, cells).sum() + np.log2(cells + 1).sum() + n * np.log2(max(k, 1)) + k * np.log2(n + 1))


def description_clusters(a: np.ndarray, seed: int = 0, most: int = 16, rounds: int = 10) -> np.ndarray:
    """Groups of unequal size that shorten the description: split the costliest group while that pays, then let vertices choose their group."""
    n = len(a)
    part = np.zeros(n, np.int64)
    best = description_bits(a, part)
    while n and part.max() + 1 < most:
        k = int(part.max()) + 1
        onehot = np.eye(k)[part]
        sizes = onehot.sum(axis=0)
        costs = _entropy(onehot.T @ a @ onehot, np.outer(sizes, sizes)).sum(axis=1) / np.maximum(sizes, 1)
        own = np.flatnonzero(part == costs.argmax())
        if len(own) < 2:
            break
        trial = part.copy()
        inner = a[np.ix_(own, own)].sum(axis=1)
        trial[own[inner > np.median(inner)]] = k
        if (trial == k).sum() in (0, len(own)):
            trial[own[len(own) // 2:]] = k
        for _ in range(rounds):
            onehot = np.eye(k + 1)[trial]
            sizes = onehot.sum(axis=0)
            rate = np.clip((onehot.T @ a @ onehot + 0.5) / (np.outer(sizes, sizes) + 1), 1e-9, 1 - 1e-9)
            links = a @ onehot  # links of each vertex into each group
            cost = -(links @ np.log2(rate).T + (sizes[None, :] - links) @ np.log2(1 - rate).T)
            new = cost.argmin(axis=1)
            if (new == trial).all():
                break
            trial = new
        _, trial = np.unique(trial, return_inverse=True)
        now = description_bits(a, trial)
        if trial.max() + 1 <= k or now >= best - 1e-9:
            break
        part, best = trial, now
    return part


BISECTORS = {"swap": swap_bisection, "spectral": lambda a, seed=0: spectral_parts(a, 2, seed), "random": lambda a, seed=0: np.random.default_rng(seed).permutation(np.arange(len(a)) % 2)}
KWAY = {"spectral": spectral_parts, "multilevel": multilevel_parts}
