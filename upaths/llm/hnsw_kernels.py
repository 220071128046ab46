"""Python kernels of embedding near-dedup: a navigable small-world graph, built and searched many vectors at a time."""

from __future__ import annotations

import logging
import pickle

import numpy as np
import pandas as pd

from upaths.llm.simhash_kernels import stars

#: Links a node on the upper layers (twice as many on the ground), beam while building, nodes expanded in one step.
M, EF_BUILD, STEP = 12, 48, 4
#: Vectors searched together, queries audited against an exact scan, recall that an audit must show, first and last beam.
QUERIES, AUDIT, RECALL, EF, EF_MAX = 512, 48, 0.995, 32, 512
#: Nodes of a block of an exact scan.
SCAN = 8192
NOT = np.int32(-1)


class Graph:
    """Unit vectors with per-layer neighbour lists; node 0 enters, as it is on every layer."""

    def __init__(self, vectors: np.ndarray, seed: int = 7):
        self.x = vectors.astype(np.float32)
        n = len(vectors)
        level = np.floor(-np.log(np.random.default_rng(seed).random(n)) / np.log(M)).astype(int) if n else np.empty(0, int)
        if n:
            level[0] = max(1, level.max())
        self.level = level
        self.links = [np.full((n, 2 * M if k == 0 else M), NOT, np.int32) for k in range((level.max() + 1) if n else 0)]
        at, size = 0, 1
        while at < n:  # each batch is at most as large as what is already linked
            self._insert(np.arange(at, min(n, at + size)))
            at += size
            size = min(QUERIES, at)

    def _insert(self, new: np.ndarray) -> None:
        if new[0] == 0:
            return
        entry = np.zeros((len(new), 1), np.int32)
        for k in range(len(self.links) - 1, -1, -1):
            here = np.flatnonzero(self.level[new] >= k)
            found, sims = self.search_layer(self.x[new], entry, k, EF_BUILD if len(here) else 1)
            entry = found[:, : 1 if not len(here) else 4]
            if not len(here):
                continue
            ids = new[here]
            # vectors of the batch do not find each other in the graph: they are candidates of one another
            own = self.x[ids] @ self.x[ids].T
            np.fill_diagonal(own, -2)
            few = min(len(ids), M)
            mates = np.argpartition(-own, few - 1, axis=1)[:, :few]
            cand = np.concatenate([found[here], ids[mates].astype(np.int32)], axis=1)
            score = np.concatenate([sims[here], np.take_along_axis(own, mates, 1)], axis=1)
            score[cand == ids[:, None]] = -2
            chosen = self._diverse(cand, score, M)
            self.links[k][ids, :M] = chosen
            self._back(ids, chosen, k)

    def _diverse(self, cand: np.ndarray, score: np.ndarray, keep: int) -> np.ndarray:
        """Of each row's candidates, best first, those that are closer to the row than to any chosen so far; the
        best of the others fill what stays free."""
        score = np.where(cand < 0, -2, score)
        order = np.argsort(-score, axis=1, kind="stable")
        cand, score = np.take_along_axis(cand, order, 1), np.take_along_axis(score, order, 1)
        v = self.x[np.maximum(cand, 0)]
        among = np.einsum("qid,qjd->qij", v, v, optimize=True)
        n, c = cand.shape
        taken, count = np.zeros((n, c), bool), np.zeros(n, int)
        again = (cand[:, :, None] == cand[:, None, :]) & (np.arange(c)[:, None] > np.arange(c)[None, :])
        bad = (score <= -2) | again.any(2)
        for i in range(c):
            crowded = ((among[:, i, :] > score[:, i : i + 1]) & taken).any(1)
            take = ~bad[:, i] & ~crowded & (count < keep)
            taken[:, i] = take
            count += take
        rank = np.where(taken, 0, np.where(bad, 2, 1)) * c + np.arange(c)
        pick = np.argsort(rank, axis=1)[:, :keep]
        out = np.take_along_axis(cand, pick, 1)
        out[np.take_along_axis(rank, pick, 1) >= 2 * c] = NOT
        if out.shape[1] < keep:
            out = np.concatenate([out, np.full((n, keep - out.shape[1]), NOT, np.int32)], axis=1)
        return out

    def _back(self, ids: np.ndarray, chosen: np.ndarray, k: int) -> None:
        """Links back from the chosen neighbours; lists that overflow are thinned by the same rule."""
        to, frm = chosen.ravel(), np.repeat(ids, chosen.shape[1])
        ok = to >= 0
        to, frm = to[ok], frm[ok]
        order = np.argsort(to, kind="stable")
        to, frm = to[order], frm[order]
        who, first, count = np.unique(to, return_index=True, return_counts=True)
        width = min(int(count.max()), 4 * M) if len(who) else 0
        if not width:
            return
        extra = np.full((len(who), width), NOT, np.int32)
        slot = np.arange(len(to)) - np.repeat(first, count)
        fits = slot < width
        extra[np.repeat(np.arange(len(who)), count)[fits], slot[fits]] = frm[fits]
        cap = self.links[k].shape[1]
        both = np.concatenate([self.links[k][who], extra], axis=1)
        score = np.einsum("qd,qcd->qc", self.x[who], self.x[np.maximum(both, 0)], optimize=True)
        for at in range(0, len(who), 256):
            s = slice(at, at + 256)
            self.links[k][who[s]] = self._diverse(both[s], score[s], cap)

    def search_layer(self, q: np.ndarray, entry: np.ndarray, k: int, ef: int) -> tuple[np.ndarray, np.ndarray]:
        """Beam search of all queries in step: (ids, similarities), best first, -1 where there are fewer than ef."""
        n, links = len(q), self.links[k]
        seen = np.zeros((n, len(self.x)), bool)
        row = np.arange(n)[:, None]
        ids = np.full((n, ef), NOT, np.int32)
        sims = np.full((n, ef), -2, np.float32)
        done = np.ones((n, ef), bool)
        live = np.arange(n)
        fresh = entry
        while len(live):
            # new nodes of each live query, without those seen and without repeats in the row
            at = row[: len(live)]
            fresh = np.sort(fresh, axis=1)
            ok = fresh >= 0
            ok[:, 1:] &= fresh[:, 1:] != fresh[:, :-1]
            ok &= ~seen[live[:, None], np.maximum(fresh, 0)]
            seen[live[:, None].repeat(fresh.shape[1], 1)[ok], fresh[ok]] = True
            s = np.full(fresh.shape, -2, np.float32)
            who, col = np.nonzero(ok)
            s[who, col] = np.einsum("nd,nd->n", q[live[who]], self.x[fresh[who, col]])
            all_ids = np.concatenate([ids[live], np.where(ok, fresh, NOT)], axis=1)
            all_sims = np.concatenate([sims[live], s], axis=1)
            all_done = np.concatenate([done[live], ~ok], axis=1)
            top = np.argsort(-all_sims, axis=1, kind="stable")[:, :ef]
            ids[live], sims[live], done[live] = all_ids[at, top], all_sims[at, top], all_done[at, top]
            # the best STEP nodes not expanded yet
            open_ = ~done[live]
            nth = np.cumsum(open_, axis=1)
            expand = open_ & (nth <= STEP)
            more = expand.any(1)
            live, expand = live[more], expand[more]
            if not len(live):
                break
            r, c = np.nonzero(expand)
            done[live[r], c] = True
            fresh = np.full((len(live), STEP * links.shape[1]), NOT, np.int32)
            slot = (np.cumsum(expand, axis=1) - 1)[r, c]
            for j in range(STEP):
                mine = slot == j
                fresh[r[mine], j * links.shape[1] : (j + 1) * links.shape[1]] = links[ids[live[r[mine]], c[mine]]]
        return ids, sims

    def hidden(self) -> np.ndarray:
        """Marks the nodes that no ground links lead to from the entry."""
        out = np.ones(len(self.x), bool)
        front = np.zeros(1, np.int64)
        while len(front):
            out[front] = False
            to = np.unique(self.links[0][front])
            to = to[to >= 0]
            front = to[out[to]]
        return out

    def search(self, q: np.ndarray, ef: int) -> tuple[np.ndarray, np.ndarray]:
        entry = np.zeros((len(q), 1), np.int32)
        for k in range(len(self.links) - 1, 0, -1):
            found, _ = self.search_layer(q, entry, k, 4)
            entry = found[:, :2]
        return self.search_layer(q, entry, 0, ef)


def unit(rows) -> np.ndarray:
    x = np.array([np.asarray(r, np.float64) for r in rows], np.float64)
    x = x / np.abs(x).max(1, keepdims=True)  # so that very large or small components do not over- or underflow
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def build(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
    """One shard -> its index as bytes."""
    frame = frame.sort_values(["h1", "node"])  # in no order of the ids
    x = unit(frame["embedding"])
    graph = Graph(x)
    blob = pickle.dumps((frame["node"].to_numpy(), frame["size"].to_numpy(), x, graph.level, graph.links), protocol=5)
    return pd.DataFrame({"dim": [key[0]], "shard": [key[1]], "index": [blob]})


def scan(q: np.ndarray, exact: np.ndarray, least: float):
    """Yields (query index, node index) of all cosines >= least, by products of blocks of nodes."""
    for at in range(0, len(exact), SCAN):
        i, j = np.nonzero(q @ exact[at : at + SCAN].T >= least)
        yield i, at + j


def spread(rows: np.ndarray) -> np.ndarray:
    return rows[np.linspace(0, len(rows) - 1, min(AUDIT, len(rows))).astype(int)]


def found_pairs(graph: Graph, exact: np.ndarray, q: np.ndarray, least: float):
    """Yields (query index, node index) of cosines >= least: beam search, widened until the block's audits pass.

    Audited are queries of the block, those among them with links, and vectors of the shard itself (probes), which have
    themselves as a link at least. A block whose audits still fail at the widest beam is scanned exactly, as are nodes
    that no links lead to.
    """
    n = len(exact)
    hidden = graph.hidden()
    unseen, probes = np.flatnonzero(hidden), exact[spread(np.arange(n))]
    for at in range(0, len(q), QUERIES):
        part = q[at : at + QUERIES]
        asked, audits = np.concatenate([part, probes]), None
        ef = min(EF, n)
        while True:
            ids, sims = graph.search(asked.astype(np.float32), ef)
            near = (sims >= least - 1e-4) & (ids >= 0)
            full = near[:, -1]  # the beam may have ended among links
            if audits is None:
                drawn = np.union1d(spread(np.arange(len(part))), spread(np.flatnonzero(near[: len(part)].any(1))))
                audits = []
                for rows in (drawn, np.arange(len(part), len(asked))):
                    truth = np.zeros((len(rows), n), bool)
                    for i, j in scan(asked[rows], exact, least):
                        truth[i, j] = True
                    truth[:, unseen] = False
                    audits.append((rows, truth))
            passed = True
            for rows, truth in audits:  # full beams count as right, as they are scanned below
                hit = sum(int(truth[k].sum() if full[i] else truth[k, ids[i][near[i]]].sum()) for k, i in enumerate(rows))
                passed &= hit >= RECALL * truth.sum() - 1e-9
            if passed or ef >= min(n, EF_MAX):
                break
            ef = min(n, 2 * ef)
        if not passed:
            logging.getLogger(__name__).warning("audit failed at a beam of %d: %d queries scanned over %d vectors", ef, len(part), n)
            for i, j in scan(part, exact, least):
                yield at + i, j
            continue
        near, full = near[: len(part)], full[: len(part)]
        i, c = np.nonzero(near & ~full[:, None])
        j = ids[i, c]
        good = (np.einsum("nd,nd->n", part[i], exact[j]) >= least) & ~hidden[j]
        yield at + i[good], j[good].astype(np.int64)
        few = np.flatnonzero(~full)
        for i, j in scan(part[few], exact[unseen], least):
            yield at + few[i], unseen[j]
        for k in np.flatnonzero(full):  # more links than the beam holds: an exact scan of the shard
            j = np.flatnonzero(exact @ part[k] >= least)
            yield np.full(len(j), at + k), j


def link(least: float):
    """(queries of one block, one shard's index) -> rows (node, links, a, b): link counts, and links as stars."""

    def run(key: tuple, queries: pd.DataFrame, index: pd.DataFrame) -> pd.DataFrame:
        if not len(queries) or not len(index):
            return pd.DataFrame({"node": [], "links": [], "a": [], "b": []})
        node, size, exact, level, links = pickle.loads(index["index"].iloc[0])
        graph = Graph.__new__(Graph)
        graph.x, graph.level, graph.links = exact.astype(np.float32), level, links
        queries = queries.sort_values("node")
        q, q_node = unit(queries["embedding"]), queries["node"].to_numpy()
        total = np.zeros(len(q), np.int64)
        ids = np.unique(np.concatenate([q_node, node]))
        at_q, at_n = np.searchsorted(ids, q_node), np.searchsorted(ids, node)

        def pairs():
            for i, j in found_pairs(graph, exact, q, least):
                other = q_node[i] != node[j]
                i, j = i[other], j[other]
                np.add.at(total, i, size[j])
                yield at_q[i], at_n[j]

        root = stars(len(ids), pairs())
        moved = np.flatnonzero(root != np.arange(len(ids)))
        out = [pd.DataFrame({"node": q_node[total > 0], "links": total[total > 0], "a": pd.array([pd.NA] * int((total > 0).sum()), "Int64"), "b": pd.array([pd.NA] * int((total > 0).sum()), "Int64")})]
        out.append(pd.DataFrame({"node": pd.array([pd.NA] * len(moved), "Int64"), "links": 0, "a": ids[moved], "b": ids[root[moved]]}))
        return pd.concat(out, ignore_index=True).astype("Int64")

    return run
