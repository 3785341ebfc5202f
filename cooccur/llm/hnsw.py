"""Hierarchical navigable small-world graph over one shard of unit vectors, in array operations.

Vectors have geometric levels; the graph of a level joins those of that level or
above.  Levels are built from the top.  Vectors enter a level in batches: each
batch is searched in the graph so far, starting from its nearest vector of the
level above, its members are compared with one another, and neighbours are
chosen for closeness and diversity.  A search runs all queries of a batch in
lockstep.
"""

from __future__ import annotations

import numpy as np

#: Neighbours a vector chooses (twice as many are kept on the lowest level) and beam while building.
CHOOSE, BUILD_BEAM, BATCH, AT_ONCE = 12, 40, 512, 4


class Graph:
    def __init__(self, x: np.ndarray, seed: int = 7):
        self.x = np.ascontiguousarray(x, np.float32)
        n = len(x)
        draw = np.random.default_rng(seed).random(n)
        level = np.minimum((-np.log(np.maximum(draw, 1e-12)) / np.log(CHOOSE)).astype(int), 8)
        self.order = np.argsort(-level, kind="stable")
        self.sizes = [int((level >= k).sum()) for k in range(level.max() + 1)] if n else []
        self.layers: list[np.ndarray] = [np.empty(0)] * len(self.sizes)
        for k in range(len(self.sizes) - 1, -1, -1):
            self._build(k)

    def _build(self, k: int) -> None:
        nodes = self.order[: self.sizes[k]]
        width = CHOOSE * (2 if k == 0 else 1)
        links = self.layers[k] = np.full((len(self.x), width), -1, np.int32)
        done = min(len(nodes), 128)
        first = nodes[:done]
        sims = self.x[first] @ self.x[first].T
        np.fill_diagonal(sims, -2)
        near = np.argsort(-sims, axis=1, kind="stable")[:, : min(done - 1, BUILD_BEAM)]
        self._connect(links, first, first[near], np.take_along_axis(sims, near, 1))
        while done < len(nodes):
            batch = nodes[done : done + min(BATCH, done)]
            q = self.x[batch]
            ids, sims = self._beam(k, q, self._entry(k, q, first[0]), BUILD_BEAM)
            own = q @ q.T
            np.fill_diagonal(own, -2)
            near = np.argsort(-own, axis=1, kind="stable")[:, :BUILD_BEAM]
            ids = np.concatenate([ids, batch[near]], axis=1)
            sims = np.concatenate([sims, np.take_along_axis(own, near, 1)], axis=1)
            best = np.argsort(-sims, axis=1, kind="stable")[:, :BUILD_BEAM]
            self._connect(links, batch, np.take_along_axis(ids, best, 1), np.take_along_axis(sims, best, 1))
            done += len(batch)

    def _choose(self, ids: np.ndarray, sims: np.ndarray, width: int) -> np.ndarray:
        """Of candidates in falling order, those nearer to the vector than to any chosen before; then the nearest others."""
        rows, n = ids.shape
        chosen = np.full((rows, width), -1, np.int64)
        count = np.zeros(rows, int)
        taken = np.zeros((rows, n), bool)
        kept = np.zeros((rows, width, self.x.shape[1]), np.float32)
        for j in range(n):
            c = ids[:, j]
            x = self.x[c]
            like = np.einsum("rwd,rd->rw", kept, x)
            like[np.arange(width)[None, :] >= count[:, None]] = -2
            ok = (c >= 0) & (sims[:, j] > like.max(axis=1)) & (count < width) & (sims[:, j] > -2)
            r = np.flatnonzero(ok)
            chosen[r, count[r]], kept[r, count[r]] = c[r], x[r]
            taken[r, j] = True
            count[r] += 1
        for j in range(n):
            r = np.flatnonzero(~taken[:, j] & (ids[:, j] >= 0) & (count < width) & (sims[:, j] > -2))
            chosen[r, count[r]] = ids[r, j]
            count[r] += 1
        return chosen

    def _connect(self, links: np.ndarray, nodes: np.ndarray, ids: np.ndarray, sims: np.ndarray) -> None:
        if not ids.shape[1]:
            return
        chosen = self._choose(ids, sims, CHOOSE)
        links[nodes, :CHOOSE] = chosen
        rows, cols = np.nonzero(chosen >= 0)
        source, target = nodes[rows], chosen[rows, cols]
        by = np.argsort(target, kind="stable")
        nodes_in, first = np.unique(target[by], return_index=True)
        full = []
        for node, new in zip(nodes_in.tolist(), np.split(source[by], first[1:]), strict=True):
            held = links[node]
            free = np.flatnonzero(held < 0)
            new = new[~np.isin(new, held)]
            if len(new) <= len(free):
                links[node, free[: len(new)]] = new
            else:
                full.append((node, np.concatenate([held[held >= 0], new])))
        for i in range(0, len(full), BATCH):
            some = full[i : i + BATCH]
            owners = np.array([node for node, _ in some])
            every = np.full((len(some), max(len(e) for _, e in some)), -1, np.int64)
            for row, (_, e) in zip(every, some, strict=True):
                row[: len(e)] = e
            s = np.einsum("rmd,rd->rm", self.x[every], self.x[owners])
            s[every < 0] = -3
            best = np.argsort(-s, axis=1, kind="stable")[:, : 3 * links.shape[1]]
            links[owners] = self._choose(np.take_along_axis(every, best, 1), np.take_along_axis(s, best, 1), links.shape[1])

    def _entry(self, k: int, q: np.ndarray, start: int) -> np.ndarray:
        at = np.full(len(q), self.order[0] if len(self.order) else start)
        for level in range(len(self.layers) - 1, k, -1):
            ids, _ = self._beam(level, q, at, 1)
            at = ids[:, 0]
        return at

    def _beam(self, k: int, q: np.ndarray, entry: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        links, x, b = self.layers[k], self.x, len(q)
        at = np.arange(b)
        ids = np.full((b, beam), -1, np.int64)
        sims = np.full((b, beam), -3, np.float32)
        fresh = np.zeros((b, beam), bool)
        seen = np.zeros((b, len(x) + 1), bool)
        ids[:, 0], fresh[:, 0] = entry, True
        sims[:, 0] = np.einsum("bd,bd->b", x[entry], q)
        seen[at, entry] = True
        seen[:, -1] = True
        m = min(AT_ONCE, beam)
        while True:
            score = np.where(fresh, sims, -3)
            pick = np.argsort(-score, axis=1, kind="stable")[:, :m] if beam > m else np.broadcast_to(np.arange(beam), (b, beam))
            live = np.take_along_axis(fresh, pick, 1)
            rows = np.flatnonzero(live.any(axis=1))
            if not len(rows):
                return ids, sims
            pick, live = pick[rows], live[rows]
            nodes = np.where(live, ids[rows[:, None], pick], -1)
            fresh[rows[:, None], pick] = False
            near = np.where(nodes[:, :, None] >= 0, links[nodes], -1).reshape(len(rows), -1)
            near.sort(axis=1)
            near[:, 1:][near[:, 1:] == near[:, :-1]] = -1
            near = np.where(seen[rows[:, None], near], -1, near)
            seen[rows[:, None], near] = True
            s = np.einsum("bmd,bd->bm", x[near], q[rows])
            s[near < 0] = -3
            all_ids = np.concatenate([ids[rows], near], axis=1)
            all_sims = np.concatenate([sims[rows], s], axis=1)
            all_fresh = np.concatenate([fresh[rows], near >= 0], axis=1)
            best = np.argsort(-all_sims, axis=1, kind="stable")[:, :beam]
            ids[rows] = np.take_along_axis(all_ids, best, 1)
            sims[rows] = np.take_along_axis(all_sims, best, 1)
            fresh[rows] = np.take_along_axis(all_fresh, best, 1)

    def search(self, q: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids (-1: none) and similarities of up to ``beam`` near vectors of each query."""
        q = np.ascontiguousarray(q, np.float32)
        out = [self._beam(0, q[i : i + BATCH], self._entry(0, q[i : i + BATCH], 0), min(beam, len(self.x))) for i in range(0, len(q), BATCH)]
        return np.concatenate([o[0] for o in out]), np.concatenate([o[1] for o in out])

    def dump(self) -> bytes:
        """The graph without its vectors."""
        head = np.array([len(self.layers), *self.sizes], np.int32)
        return b"".join([head.tobytes(), self.order.astype(np.int32).tobytes(), *[a.tobytes() for a in self.layers]])

    @classmethod
    def load(cls, x: np.ndarray, data: bytes) -> Graph:
        own = cls.__new__(cls)
        own.x = np.ascontiguousarray(x, np.float32)
        n, k = len(x), int(np.frombuffer(data, np.int32, 1)[0])
        own.sizes = np.frombuffer(data, np.int32, k, 4).tolist()
        at = 4 * (1 + k)
        own.order = np.frombuffer(data, np.int32, n, at).astype(np.int64)
        at += 4 * n
        own.layers = []
        for level in range(k):
            width = CHOOSE * (2 if level == 0 else 1)
            own.layers.append(np.frombuffer(data, np.int32, n * width, at).reshape(n, width))
            at += 4 * n * width
        return own
