"""Clusters with sparse models, and the loop that merges the nearest two (numpy; runs inside one task).

A cluster keeps probabilities of its own items only. Distances from one cluster to all others are summed over flat
arrays of everybody's own pairs; pairs that only the one holds are summed once for all others and corrected where
another cluster holds an item of them. Costs follow the items that clusters have, not the items there are.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np

from profilefold.functions.smoothing import LAMBDA, TINY

#: Pairs that one numpy step works on; bounds temporary memory.
CHUNK = 1 << 17
#: Bytes of a bitmap that are unpacked at once.
SLICE = 1 << 13


def cells(p_i, p_j, p_ij) -> np.ndarray:
    """Probabilities of both, the first only, the second only, none; stacked in front."""
    return np.stack(np.broadcast_arrays(p_ij, p_i - p_ij, p_j - p_ij, 1 - p_i - p_j + p_ij))


def logs(p: np.ndarray) -> np.ndarray:
    return np.log(np.maximum(p, TINY))


def pair_index(n: int) -> tuple[np.ndarray, np.ndarray]:
    if n not in pair_index.known:
        pair_index.known[n] = np.triu_indices(n, 1)
    return pair_index.known[n]


pair_index.known = {}


class Grown:
    """Columns that grow by appending and are squeezed when half of them belong to nobody."""

    def __init__(self, kinds: dict[str, tuple[type, int]]):
        self.n, self.dead = 0, 0
        self.columns = {k: np.zeros((rows, 64) if rows else 64, kind) for k, (kind, rows) in kinds.items()}
        self.span: dict[int, tuple[int, int]] = {}

    def __getitem__(self, name: str) -> np.ndarray:
        return self.columns[name][..., : self.n]

    def add(self, slot: int, **values: np.ndarray) -> None:
        size = len(values["owner"])
        if self.n + size > self.columns["owner"].shape[-1]:
            room = 2 * (self.n + size)
            for k, v in self.columns.items():
                self.columns[k] = np.zeros((*v.shape[:-1], room), v.dtype)
                self.columns[k][..., : self.n] = v[..., : self.n]
        for k, v in values.items():
            self.columns[k][..., self.n : self.n + size] = v
        self.span[slot] = (self.n, size)
        self.n += size

    def drop(self, slot: int, nobody: int) -> None:
        start, size = self.span.pop(slot)
        self.columns["owner"][start : start + size] = nobody
        self.dead += size
        if self.dead * 2 > self.n:
            keep = np.flatnonzero(self["owner"] != nobody)
            for k, v in self.columns.items():
                self.columns[k] = v[..., keep]
            self.span = {k: (int(np.searchsorted(keep, at)), n) for k, (at, n) in self.span.items()}
            self.n, self.dead = len(keep), 0


class Models:
    """Clusters in numbered slots: own items, their single and pair probabilities, and smoothed cells with logarithms."""

    def __init__(self, chi: np.ndarray, u: np.ndarray, lam: float = LAMBDA, theta: Sequence[np.ndarray] | None = None):
        self.slots, self.d = chi.shape
        self.lam, self.u = lam, u
        u1 = np.diag(u)
        self.back = lam * np.clip(cells(u1[:, None], u1[None, :], u), 0, 1)  # what a pair gets from the background
        self.back1 = lam * np.stack([u1, 1 - u1])
        self.chi = chi.copy()
        self.unit = np.ones(self.slots + 1, bool)
        self.size = np.zeros(self.slots + 1, np.int64)
        self.theta: dict[int, np.ndarray] = {}
        self.pairs = Grown({"owner": (np.int64, 0), "i": (np.int32, 0), "j": (np.int32, 0), "p": (np.float64, 4), "l": (np.float64, 4)})
        self.items = Grown({"owner": (np.int64, 0), "i": (np.int32, 0), "f": (np.float64, 0), "p": (np.float64, 2), "l": (np.float64, 2)})
        for k in range(self.slots):
            self.put(k, chi[k], None if theta is None else theta[k])

    def _smooth(self, i: np.ndarray, j: np.ndarray, p_i, p_j, p_ij) -> np.ndarray:
        return np.clip(self.back[:, i, j] + (1 - self.lam) * cells(p_i, p_j, p_ij), 0, 1)

    def _smooth1(self, i: np.ndarray, f: np.ndarray) -> np.ndarray:
        return np.clip(self.back1[:, i] + (1 - self.lam) * np.stack([f, 1 - f]), 0, 1)

    def put(self, slot: int, chi: np.ndarray, theta: np.ndarray | None = None) -> None:
        """theta: pair probabilities of the own items, singles on the diagonal; None: one pattern, all are 1."""
        own = np.flatnonzero(chi)
        a, b = pair_index(len(own))
        t = np.ones((len(own), len(own))) if theta is None else theta
        one = np.diag(t)
        self.chi[slot], self.size[slot], self.theta[slot] = chi, len(own), t
        self.unit[slot] = theta is None or bool((t == 1).all())
        p = self._smooth(own[a], own[b], one[a], one[b], t[a, b])
        self.pairs.add(slot, owner=np.full(len(a), slot), i=own[a], j=own[b], p=p, l=logs(p))
        p = self._smooth1(own, one)
        self.items.add(slot, owner=np.full(len(own), slot), i=own, f=one, p=p, l=logs(p))

    def drop(self, slot: int) -> None:
        for x in (self.pairs, self.items):
            x.drop(slot, self.slots)
        self.chi[slot] = False
        del self.theta[slot]

    def blend(self, p: int, q: int, a: float, b: float) -> tuple[np.ndarray, np.ndarray]:
        """Items and theta of two clusters together: probabilities weigh by a and b, missing ones count as 0."""
        chi = self.chi[p] | self.chi[q]
        own = np.flatnonzero(chi)
        out = np.zeros((len(own), len(own)))
        for k, w in ((p, a), (q, b)):
            at = np.searchsorted(own, np.flatnonzero(self.chi[k]))
            out[np.ix_(at, at)] += w * self.theta[k]
        return chi, out / (a + b)

    def distances(self, slot: int, combo: int | str, slot_first: bool, measure: str = "kl") -> np.ndarray:
        """Divergence between the cluster of ``slot`` and every slot's; slot_first: whether it is the first argument."""
        d, nobody = self.d, self.slots
        mine = self.chi[slot]
        own = np.flatnonzero(mine)
        one, two = np.zeros(d), np.zeros((d, d))
        one[own] = np.diag(self.theta[slot])
        two[np.ix_(own, own)] = self.theta[slot]

        def term(p: np.ndarray, lp: np.ndarray, g: np.ndarray, lg: np.ndarray) -> np.ndarray:
            """Of the others' cells p against this cluster's g, summed over cells."""
            if measure == "js":
                half = logs((p + g) / 2)
                return (p * (lp - half) + g * (lg - half)).sum(0) / 2
            return (g * (lg - lp)).sum(0) if slot_first else (p * (lp - lg)).sum(0)

        total = np.zeros(nobody + 1)
        add = lambda owner, values: np.add(total, np.bincount(owner, values, nobody + 1), out=total)
        i1, f1, o1 = self.items["i"], self.items["f"], self.items["owner"]
        shared = mine[i1]
        if combo != 1:
            g1 = self._smooth1(np.arange(d), one)
            lg1 = logs(g1)
            held = term(self.items["p"], self.items["l"], g1[:, i1], lg1[:, i1])  # of items that the other has
            lacked = term(self.back1 + np.array([[0.0], [1 - self.lam]]), logs(self.back1 + np.array([[0.0], [1 - self.lam]])), g1, lg1)  # and has not
            common = np.bincount(o1, shared, nobody + 1)
            if combo == 3:
                add(o1, np.where(self.size[o1] == 1, held, 0.0))
                if len(own) == 1:
                    total += lacked[own[0]]
                    add(o1, np.where(shared, held - lacked[i1], 0.0))
            else:
                total += lacked[own].sum()
                add(o1, np.where(shared, -lacked[i1], 0.0))
                keep = ~shared if combo == 2 else np.ones(len(i1), bool)
                if combo == 2:
                    keep = keep | (common[o1] < 2)
                add(o1, np.where(keep, held, 0.0))
            if combo == "single":
                return np.maximum(total[:nobody], 0)
        every = np.arange(d)
        g = self._smooth(every[:, None], every[None, :], one[:, None], one[None, :], two)
        lg = logs(g)
        n, i2, j2, o2 = self.pairs.n, self.pairs["i"], self.pairs["j"], self.pairs["owner"]
        wide = combo != 2
        if wide:
            zero = self.back + np.array([0.0, 0, 0, 1 - self.lam])[:, None, None]
            none = term(zero, logs(zero), g, lg)  # pairs of which the other has no item
            unit = self.back + np.array([0.0, 1 - self.lam, 0, 0])[:, None, None]
            first = term(unit, logs(unit), g, lg)  # pairs of which it has the first, with certainty
            np.fill_diagonal(none, 0)
            np.fill_diagonal(first, 0)
            at = np.zeros((d, d), bool)
            at[np.ix_(own, own)] = True
            total += np.where(at, none, 0).sum() / 2
            alone = np.where(at, none, 0).sum(1)
            reach = first[:, own].sum(1)  # pairs of an item with those of this cluster
        for a in range(0, n, CHUNK):
            cut = slice(a, a + CHUNK)
            i, j, o = i2[cut], j2[cut], o2[cut]
            both = mine[i] & mine[j]
            value = term(self.pairs["p"][:, cut], self.pairs["l"][:, cut], g[:, i, j], lg[:, i, j])
            if not wide:
                add(o, np.where(both & (common[o] > 1), value, 0.0))
                continue
            value += np.where(both, none[i, j], 0.0)
            certain = self.unit[o]
            if combo == 3:
                value -= np.where(both & certain, first[i, j] + first[j, i], 0.0)
            else:
                value -= np.where(certain, first[i, j] * mine[j] + first[j, i] * mine[i], 0.0)
            add(o, value)
        if wide:
            use = shared if combo == 3 else np.ones(len(i1), bool)
            add(o1, np.where(shared, -alone[i1], 0.0) + np.where(use & self.unit[o1], reach[i1], 0.0))
            rows = np.flatnonzero(use & ~self.unit[o1] & (o1 != nobody))
            step = max(1, CHUNK // max(len(own), 1))
            for a in range(0, len(rows), step):
                r = rows[a : a + step]
                i, f, o = i1[r], f1[r], o1[r]
                p = self._smooth(i[:, None], own[None, :], f[:, None], 0.0, 0.0)
                value = term(p, logs(p), g[:, i[:, None], own[None, :]], lg[:, i[:, None], own[None, :]])
                add(o, np.where(self.chi[o][:, own], 0.0, value).sum(1))
        return np.maximum(total[:nobody], 0)


def rows_of_distances(chi: np.ndarray, u: np.ndarray, lam: float, combo: int | str, direction: str, measure: str, ks: Sequence[int], theta: Sequence[np.ndarray] | None = None) -> Iterator[tuple[int, np.ndarray]]:
    """(k, distances to k + 1, k + 2, ..) for each k asked for; rounded to 1e-9, so that equal ones are equal anywhere."""
    model = Models(chi, u, lam, theta)
    for k in ks:
        yield k, np.round(model.distances(k, combo, direction == "low_high", measure)[k + 1 :], 9)


class Covers:
    """Transactions of each cluster as packed bits over types; shares are exact."""

    def __init__(self, bits: np.ndarray, weights: np.ndarray, total: float):
        self.bits, self.weights, self.total = bits, weights, total

    def _share(self, row: np.ndarray) -> float:
        parts = ((np.unpackbits(row[at : at + SLICE]), self.weights[8 * at : 8 * (at + SLICE)]) for at in range(0, len(row), SLICE))
        return sum(float(x[: len(w)] @ w) for x, w in parts) / self.total

    def join(self, p: int, q: int) -> float:
        np.bitwise_or(self.bits[p], self.bits[q], out=self.bits[p])
        return self._share(self.bits[p])

    def apart(self, p: int, q: int) -> float:
        """One minus the Jaccard similarity of two clusters' transactions."""
        return 1 - self._share(self.bits[p] & self.bits[q]) / max(self._share(self.bits[p] | self.bits[q]), 1e-300)


class Sketches:
    """Transactions of each cluster as its ``k`` types of smallest hash, with weights; shares are estimates.

    A cluster of fewer types is known in full. Else each type is in with the chance that its hash lies below the
    k-th smallest, and weights are divided by that chance. Memory is bounded whatever the number of types.
    """

    def __init__(self, hashes: list[np.ndarray], weights: list[np.ndarray], total: float, k: int):
        self.hashes, self.weights, self.total, self.k = list(hashes), list(weights), total, k

    def _mass(self, h: np.ndarray, w: np.ndarray) -> float:
        if len(h) < self.k:
            return float(w.sum())
        return float(w[: self.k - 1].sum()) / (float(h[self.k - 1]) / 2.0**64)

    def _union(self, p: int, q: int) -> tuple[np.ndarray, np.ndarray]:
        h, first = np.unique(np.concatenate([self.hashes[p], self.hashes[q]]), return_index=True)
        w = np.concatenate([self.weights[p], self.weights[q]])[first]
        return h[: self.k], w[: self.k]

    def join(self, p: int, q: int) -> float:
        self.hashes[p], self.weights[p] = self._union(p, q)
        self.hashes[q] = self.weights[q] = np.zeros(0)
        return min(1.0, self._mass(self.hashes[p], self.weights[p]) / self.total)

    def apart(self, p: int, q: int) -> float:
        h, w = self._union(p, q)
        both = np.isin(h, self.hashes[p]) & np.isin(h, self.hashes[q])
        either = w[: self.k - 1].sum() if len(h) >= self.k else w.sum()
        return 1 - float(w[: self.k - 1][both[: self.k - 1]].sum() if len(h) >= self.k else w[both].sum()) / max(float(either), 1e-300)


def merge_loop(
    chi: np.ndarray, rho: np.ndarray, u: np.ndarray, covers: Covers | Sketches | None, K: int, combo: int | str = 3, lam: float = LAMBDA, tie: str = "gap", direction: str = "low_high",
    measure: str = "kl", stop: float | None = None, rebuild: Callable[[int, np.ndarray], np.ndarray] | None = None, theta: Sequence[np.ndarray] | None = None, near: np.ndarray | None = None,
) -> list[tuple]:
    """Merges the nearest two clusters until K are left: (left, right, new, kl, gap, rho) for each step.

    Of equally near pairs the tie measure decides, then the ids. A new cluster takes the slot of one it is made of, so
    the table of distances never grows; each cluster remembers its nearest one and looks again only when that is gone.
    covers may be None: then shares of unions are bounded by their sum. rebuild(slot, items) gives exact probabilities.
    theta: models of clusters merged before. near: distances that are known, else they are computed here.
    """
    m = len(chi)
    model, rho, name = Models(chi, u, lam, theta), np.array(rho, float), np.arange(m)
    if near is None:
        near = np.full((m, m), np.inf)
        for k, row in rows_of_distances(chi, u, lam, combo, direction, measure, range(m - 1), theta):
            near[k, k + 1 :] = near[k + 1 :, k] = row
    alive = np.ones(m, bool)
    partner = near.argmin(1) if m else np.zeros(0, int)
    best = near[np.arange(m), partner]
    out = []
    for step in range(m - K):
        kl = best.min()
        if not np.isfinite(kl) or (stop is not None and kl > stop):
            break
        rows = np.flatnonzero(best == kl)
        a, b = np.nonzero(near[rows] == kl)
        a = rows[a]
        a, b = a[name[a] < name[b]], b[name[a] < name[b]]
        if tie == "gap":
            s = np.round(np.abs(rho[a] - rho[b]) / np.maximum(np.maximum(rho[a], rho[b]), 1e-300), 9)
        elif tie == "overlap":
            s = np.round([covers.apart(x, y) for x, y in zip(a, b)], 9)
        else:
            s = np.zeros(len(a))
        pick = np.lexsort((name[b], name[a], s))[0]
        p, q, second = int(a[pick]), int(b[pick]), float(s[pick])
        merged, blended = model.blend(p, q, rho[p], rho[q])
        rho_new = min(1.0, rho[p] + rho[q]) if covers is None else covers.join(p, q)
        if rebuild is not None:
            blended = rebuild(p, np.flatnonzero(merged))
        out.append((step, int(name[p]), int(name[q]), m + step, float(kl), second, float(rho_new)))
        model.drop(p)
        model.drop(q)
        model.put(p, merged, blended)
        rho[p], name[p], alive[q] = rho_new, m + step, False
        near[q], near[:, q], best[q] = np.inf, np.inf, np.inf
        row = np.round(model.distances(p, combo, direction == "high_low", measure), 9)
        row[~alive] = np.inf
        row[p] = np.inf
        near[p], near[:, p] = row, row
        lost = np.flatnonzero(alive & ((partner == p) | (partner == q)))
        closer = np.flatnonzero(alive & (row < best))
        partner[closer], best[closer] = p, row[closer]
        for r in np.append(lost, p):
            partner[r] = near[r].argmin()
            best[r] = near[r, partner[r]]
    return out
