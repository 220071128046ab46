"""Python kernels of SimHash near-dedup: fingerprints, pivot tables, links inside a cell."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash

WORD = re.compile(rb"[^\x20\x09-\x0D]+")
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
#: Columns of a block of set memberships that are multiplied at once.
COLUMNS = 4096
#: Shingle sets of texts that are kept for the next pairs of a batch.
HELD = 256


def shingle_hashes(text: str | None, k: int) -> np.ndarray:
    """XXH64 (seed 42) of every k-word shingle, repeats included; of the whole sequence if it is shorter."""
    words = WORD.findall((text or "").encode("utf-8", "surrogatepass").translate(LOWER))
    if not words:
        return np.empty(0, np.uint64)
    flat = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = [0, *(ends[:-1] + 1).tolist()]
    ends = ends.tolist()
    h = xxhash.xxh64_intdigest
    if len(words) <= k:
        return np.array([h(flat, 42)], np.uint64)
    return np.array([h(flat[a:b], 42) for a, b in zip(starts, ends[k - 1 :])], np.uint64)


def fingerprint(hashes: np.ndarray) -> int:
    """A bit is set if it is in over half of the hashes; 0 for none."""
    n = len(hashes)
    if not n:
        return 0
    votes = np.zeros(64, np.int64)
    for at in range(0, n, 4096):
        part = hashes[at : at + 4096]
        votes += np.unpackbits(part.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int(np.packbits(2 * votes > n).view(">u8")[0])


def fingerprints(k: int):
    def run(batches):
        for batch in batches:
            texts = batch.column("text").to_pylist()
            fps = np.array([fingerprint(shingle_hashes(t, k)) for t in texts], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fps)], names=["doc_id", "fp"])

    return run


def splitmix(n: int, seed: int) -> np.ndarray:
    """n reference fingerprints from a counter, the same everywhere."""
    with np.errstate(over="ignore"):
        z = (np.arange(1, n + 1, dtype=np.uint64) + np.uint64(seed)) * np.uint64(0x9E3779B97F4A7C15)
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


def pivot_table(fps: np.ndarray, pivots: np.ndarray, mask: int = (1 << 64) - 1) -> np.ndarray:
    """Hamming distances, within the mask's bits, of each fingerprint to each pivot."""
    return np.bitwise_count((fps[:, None] ^ pivots[None, :]) & np.uint64(mask)).astype(np.int8)


def split_masks(free: int, parts: int) -> list[int]:
    """The free bits in parts nearly equal runs."""
    bits = [b for b in range(64) if free >> b & 1]
    cuts = [round(i * len(bits) / parts) for i in range(parts + 1)]
    return [sum(1 << b for b in bits[i:j]) for i, j in zip(cuts, cuts[1:])]


def cells(radius: int, n_pivots: int, seed: int):
    """Rows (fp, node, cell, free) -> radius + 1 rows each, one a part of the still free bits.

    Two fingerprints within the radius agree on one part at least, so there their distances to every pivot, taken
    within the part, are equal: the row of that pivot table is the new cell.
    """
    pivots = splitmix(n_pivots, seed)

    def run(batches):
        for batch in batches:
            fps = batch.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            cell = batch.column("cell").to_numpy(zero_copy_only=False)
            free = batch.column("free").to_numpy(zero_copy_only=False)
            for f in np.unique(free):
                at = np.flatnonzero(free == f)
                idx = pa.array(at)
                for part in split_masks(int(np.uint64(np.int64(f))), radius + 1):
                    rows = pivot_table(fps[at], pivots, part)
                    keys = np.empty(len(at), np.int64)
                    salt = np.int64(np.uint64(part).view(np.int64)).tobytes()
                    for i, (c, row) in enumerate(zip(cell[at], rows)):
                        keys[i] = np.uint64(xxhash.xxh64_intdigest(np.int64(c).tobytes() + salt + row.tobytes())).view(np.int64)
                    left = np.full(len(at), np.uint64(int(np.uint64(np.int64(f))) & ~part & ((1 << 64) - 1)).view(np.int64))
                    yield pa.RecordBatch.from_arrays([batch.column("fp").take(idx), batch.column("node").take(idx), pa.array(keys), pa.array(left)], names=["fp", "node", "cell", "free"])

    return run


def close_pairs(fps: np.ndarray, radius: int, pivots: np.ndarray):
    """Index pairs within the radius: sorted by the first pivot's distance, only neighbours in that order by at most
    the radius are looked at; each further pivot discards by its coordinate difference; survivors are verified."""
    rows = pivot_table(fps, pivots)
    order = np.argsort(rows[:, 0], kind="stable")
    first = rows[order, 0].astype(np.int64)
    hi = np.searchsorted(first, first + radius, side="right")
    width = hi - np.arange(len(order)) - 1
    at = 0
    while at < len(order):  # blocks of about a million candidate pairs
        upto = at + max(1, int(np.searchsorted(np.cumsum(width[at:]), 1_000_000, side="right")))
        n = width[at:upto]
        i = np.repeat(np.arange(at, upto), n)
        j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n)
        i, j = order[i], order[j]
        for p in range(1, rows.shape[1]):
            keep = np.abs(rows[i, p] - rows[j, p]) <= radius
            i, j = i[keep], j[keep]
        near = np.bitwise_count(fps[i] ^ fps[j]) <= radius
        yield i[near], j[near]
        at = upto


def stars(n: int, pairs) -> np.ndarray:
    """Root (smallest index) of each of n items after joining the pairs; the pairs themselves are not kept."""
    root = np.arange(n)
    for i, j in pairs:
        while len(i):
            a, b = root[i], root[j]
            differ = a != b
            i, j, a, b = i[differ], j[differ], a[differ], b[differ]
            np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
            while True:
                up = root[root]
                if (up == root).all():
                    break
                root = up
    return root


def link_cells(radius: int, n_pivots: int, seed: int):
    """Groups of one cell -> links (a, b) that join each linked component of the cell as a star."""
    pivots = splitmix(n_pivots, seed)

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.drop_duplicates("node").sort_values("node")
        fps, node = frame["fp"].to_numpy().view(np.uint64), frame["node"].to_numpy()
        root = stars(len(fps), close_pairs(fps, radius, pivots))
        moved = root != np.arange(len(fps))
        return pd.DataFrame({"a": node[moved], "b": node[root[moved]]})

    return run


def link_sorted(radius: int, n_pivots: int, seed: int):
    """Like link_cells, over partitions sorted by cell: one Python call a batch, not one a cell."""
    one = link_cells(radius, n_pivots, seed)

    def run(frames):
        held = None
        for frame in frames:
            frame = frame if held is None else pd.concat([held, frame], ignore_index=True)
            if not len(frame):
                continue
            last = frame["cell"].iloc[-1]
            held, frame = frame[frame["cell"] == last], frame[frame["cell"] != last]
            yield from _links(frame, one)
        if held is not None:
            yield from _links(held, one)

    def _links(frame, one):
        if not len(frame):
            return
        cell = frame["cell"].to_numpy()
        cuts = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]]))
        ends = np.append(cuts[1:], len(cell))
        out = []
        pairs = np.flatnonzero(ends - cuts == 2)  # most cells: checked together
        if len(pairs):
            fps, node = frame["fp"].to_numpy().view(np.uint64), frame["node"].to_numpy()
            i, j = cuts[pairs], cuts[pairs] + 1
            near = (np.bitwise_count(fps[i] ^ fps[j]) <= radius) & (node[i] != node[j])
            out.append(pd.DataFrame({"a": node[i[near]], "b": node[j[near]]}))
        for k in np.flatnonzero(ends - cuts > 2):
            out.append(one(None, frame.iloc[cuts[k] : ends[k]]))
        if out:
            yield pd.concat(out, ignore_index=True)

    return run


def pivot_counts(hashes: np.ndarray, n_pivots: int) -> np.ndarray:
    """How many of a set's hashes each pivot holds; the pivots are disjoint sets that the hashes are dealt to. Counts
    of over 255 are 255: that brings two counts no further apart."""
    return np.minimum(np.bincount((hashes >> np.uint64(32)).astype(np.int64) % n_pivots, minlength=n_pivots), 255).astype(np.uint8)


def sketches(k: int, bands: int, n_pivots: int, seed: int):
    """(doc_id, text) -> class hash of the words, number of shingles, pivot counts, one blocking key a band, of two
    sampled shingles, and the SimHash of the shingles; shingles count once."""
    salt = splitmix(4 * bands, seed).reshape(2, bands, 2)

    def run(batches):
        for batch in batches:
            rows = ([], [], [], [], [], [])
            for text in batch.column("text").to_pylist():
                raw = b" ".join(WORD.findall((text or "").encode("utf-8", "surrogatepass").translate(LOWER)))
                whole = xxhash.xxh128_intdigest(raw, 1)
                rows[0].append((whole >> 64) - 2**63)
                rows[1].append((whole & (2**64 - 1)) - 2**63)
                hashes = np.unique(shingle_hashes(text, k))
                rows[2].append(len(hashes))
                rows[3].append(pivot_counts(hashes, n_pivots).tobytes())
                rows[5].append(int(np.uint64(fingerprint(hashes)).view(np.int64)))
                if not len(hashes):
                    rows[4].append([])
                    continue
                with np.errstate(over="ignore"):
                    keys = [((hashes ^ salt[0, b, 0]) * (salt[1, b, 0] | np.uint64(1))).min() * np.uint64(3) ^ ((hashes ^ salt[0, b, 1]) * (salt[1, b, 1] | np.uint64(1))).min() ^ salt[0, b, 0] for b in range(bands)]
                rows[4].append(np.array(keys, np.uint64).view(np.int64).tolist())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.int64())))], names=["doc_id", "c1", "c2", "size", "counts", "keys", "fp"])

    return run


def discard(least: float):
    """Candidate rows (a, b, na, nb, ca, cb) of sizes and pivot counts: only pairs that are surely below the similarity go.

    A shingle of one set only changes the count of one pivot by one, so the sets differ in d shingles at least, d the
    sum over the pivots of the differences of the counts. Then they share (na + nb - d) / 2 at most.
    """

    def run(batches):
        for batch in batches:
            na, nb = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("na", "nb"))
            ca, cb = (np.array([np.frombuffer(r, np.uint8) for r in batch.column(c).to_pylist()], np.int16).reshape(len(na), -1) for c in ("ca", "cb"))
            d = np.maximum(np.abs(ca - cb).sum(1, dtype=np.int64), np.abs(na - nb))
            both = (na + nb - d) // 2
            keep = pa.array(both >= least * (na + nb - both))
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], names=["a", "b"])

    return run


def verify(k: int, least: float):
    """(a, b, ta, tb) -> pairs whose shingle sets have at least that Jaccard similarity."""

    def run(batches):
        for batch in batches:
            keep, held = [], {}
            for pair in zip(batch.column("ta").to_pylist(), batch.column("tb").to_pylist()):
                for t in pair:
                    if t not in held:
                        if len(held) >= HELD:
                            held.clear()
                        held[t] = np.unique(shingle_hashes(t, k))
                x, y = (held[t] if t in held else np.unique(shingle_hashes(t, k)) for t in pair)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(both >= least * (len(x) + len(y) - both))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], names=["a", "b"])

    return run


def shared_counts(sets: list[np.ndarray]) -> np.ndarray:
    """How many values each two of the sets (sorted, without repeats) share, by products of blocks of columns."""
    n, both = len(sets), np.zeros((len(sets), len(sets)), np.int64)
    _, column, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    who = np.repeat(np.arange(n), [len(s) for s in sets])
    common = count[column] > 1  # a value of one set only is shared by no two
    column, who = (np.cumsum(count > 1) - 1)[column[common]], who[common]
    order = np.argsort(column, kind="stable")
    column, who = column[order], who[order]
    for at in range(0, int(column[-1]) + 1 if len(column) else 0, COLUMNS):
        part = slice(*np.searchsorted(column, [at, at + COLUMNS]))
        x = np.zeros((n, COLUMNS), np.float32)
        x[who[part], column[part] - at] = 1
        both += (x @ x.T).astype(np.int64)
    return both


def similar_sorted(k: int, least: float):
    """Rows (cell, node, root, text), partitions sorted by cell -> links (a, b): each two texts of a cell that are not
    of one root yet are compared exactly; those of at least that similarity are joined as stars."""

    def run(frames):
        held = None
        for frame in frames:
            frame = frame if held is None else pd.concat([held, frame], ignore_index=True)
            if len(frame):
                last = frame["cell"] == frame["cell"].iloc[-1]
                held = frame[last]
                yield from _links(frame[~last])
        if held is not None:
            yield from _links(held)

    def _links(frame):
        for _, part in frame.groupby("cell", sort=False):
            node, root = part["node"].to_numpy(), part["root"].to_numpy()
            sets = [np.unique(shingle_hashes(t, k)) for t in part["text"]]
            size, both = np.array([len(s) for s in sets]), shared_counts(sets)
            near = (both >= least * (size[:, None] + size[None, :] - both)) & (root[:, None] != root[None, :])
            top = stars(len(node), [np.nonzero(np.triu(near, 1))])
            moved = top != np.arange(len(node))
            yield pd.DataFrame({"a": node[moved], "b": node[top[moved]]})

    return run
