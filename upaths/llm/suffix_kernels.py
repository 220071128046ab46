"""Python kernels of suffix-array dedup: sampled suffixes, their digits, covered bytes."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
import zstandard

#: Length of a repeated string in bytes, and of the first digit of its sampled suffix.
WINDOW, DIGIT = 100, 32
REACH = WINDOW - DIGIT + 1  # first digits inside a window
#: Bytes that are hashed together; position bits of a sort key.
SLICE, PLACE = 1 << 21, 24
BASE = np.uint64(0xD6E8FEB86659FD93)
MIX = np.uint64(0x9E3779B97F4A7C15)


def _letters() -> np.ndarray:
    z = np.arange(1, 257, dtype=np.uint64) * MIX
    with np.errstate(over="ignore"):
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


LETTERS = _letters()
_powers = [np.ones(1, np.uint64)]


def powers(n: int) -> np.ndarray:
    if len(_powers[0]) < n:
        p = np.full(n, BASE, np.uint64)
        p[0] = 1
        _powers[0] = np.multiply.accumulate(p)
    return _powers[0][:n]


def mixed(h: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(32))) * MIX
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def block_hashes(code: np.ndarray, size: int) -> np.ndarray:
    """Polynomial hash of the `size` bytes from each position on, by doubling."""
    out, have, done = None, code, 1
    at, left = 0, size
    length = 1
    while left:
        if left & 1:
            if out is None:
                out, at = have[: len(code) - length + 1], length
            else:
                n = len(code) - at - length + 1
                out, at = out[:n] * powers(length + 1)[length] + have[at : at + n], at + length
        left >>= 1
        if left:
            n = len(code) - 2 * length + 1
            have = have[:n] * powers(length + 1)[length] + have[length : length + n]
            length *= 2
    return out


class Ranges:
    """Hashes of byte ranges: prefix hashes h(i + 1) = h(i) * BASE + letter(i), as one running sum per slice.

    With w(i) = BASE ** i, the sum of letter(i) * w(n - 1 - i) over a range, times a power, is the range's hash; the
    sum runs over weights from the right so that no inverse is needed: hash(a, b) * w(n - b) = s(b) - s(a).
    """

    INVERSE = np.uint64(pow(int(BASE), -1, 1 << 64))

    def __init__(self, code: np.ndarray):
        n = len(code)
        down = np.full(n + 1, self.INVERSE, np.uint64)
        down[0] = 1
        self.up = powers(n + 1)
        down = np.multiply.accumulate(down)
        self.sum = np.concatenate([np.zeros(1, np.uint64), np.cumsum(code * down[:n], dtype=np.uint64)])

    def __call__(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return (self.sum[b] - self.sum[a]) * self.up[b - 1]


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    m, have = x, 1
    while have * 2 <= width:
        m = np.minimum(m[: len(m) - have], m[have:])
        have *= 2
    rest = width - have
    return np.minimum(m[: len(m) - rest], m[rest:]) if rest else m


def anchors(texts: list[bytes]):
    """Sampled suffixes of the texts: (doc, place, digit, span, left, right) arrays, in order.

    Every WINDOW-byte string has one sampled suffix in it: the one with the smallest first digit, leftmost among
    equals. Neighbouring strings mostly share it: left and right say how far around `place` the strings reach that
    have it, and span hashes that whole stretch. Equal strings have equal samples at equal offsets.
    """
    out = []
    at = 0
    while at < len(texts):
        upto, size = at, 0
        while upto < len(texts) and (upto == at or size + len(texts[upto]) <= SLICE):
            size += len(texts[upto])
            upto += 1
        part = texts[at:upto]
        if len(part) == 1 and size > 4 * SLICE:  # a very long text: overlapping pieces, strings split between them
            step = 2 * SLICE
            for lo in range(0, size - WINDOW + 1, step):
                found = _anchors([part[0][lo : lo + step + WINDOW - 1]])
                if found is not None:
                    found[0][:] = at
                    found[1][:] += lo
                    out.append(found)
        else:
            found = _anchors(part)
            if found is not None:
                found[0][:] += at
                out.append(found)
        at = upto
    if not out:
        return [np.empty(0, np.int64)] * 2 + [np.empty(0, np.uint64)] * 2 + [np.empty(0, np.int64)] * 2
    return [np.concatenate(c) for c in zip(*out)]


def _anchors(texts: list[bytes]):
    sizes = np.array([len(t) for t in texts], np.int64)
    if not (sizes >= WINDOW).any():
        return None
    raw = np.frombuffer(b"".join(texts), np.uint8)
    with np.errstate(over="ignore"):
        code = LETTERS[raw]
        digit = block_hashes(code, DIGIT)
        key = (mixed(digit) & ~np.uint64((1 << PLACE) - 1)) | np.arange(len(digit), dtype=np.uint64)
        low = sliding_min(key, REACH)
        place = (low & np.uint64((1 << PLACE) - 1)).astype(np.int64)
        begin = np.cumsum(sizes) - sizes
        doc = np.repeat(np.arange(len(texts)), np.maximum(sizes - WINDOW + 1, 0))
        first = np.cumsum(np.maximum(sizes - WINDOW + 1, 0)) - np.maximum(sizes - WINDOW + 1, 0)
        s = np.arange(len(doc)) - first[doc] + begin[doc]  # starts of whole strings
        p = place[s]
        new = np.ones(len(s), bool)
        new[1:] = (p[1:] != p[:-1]) | (doc[1:] != doc[:-1])
        lo_at = np.flatnonzero(new)
        hi_at = np.append(lo_at[1:], len(s)) - 1
        lo, hi, p, doc = s[lo_at], s[hi_at] + WINDOW, p[lo_at], doc[lo_at]
        span = mixed(Ranges(code)(lo, hi) ^ mixed(((p - lo) << 8 | (hi - p)).astype(np.uint64)))
        return [doc, p - begin[doc], mixed(digit[p]), span, p - lo, hi - p]


def encode(text: str | None) -> bytes:
    return (text or "").encode("utf-8", "surrogatepass")


NO_ID = -(2**63)
#: A suffix's place and reach in one number: place, 16 bits that tell rows of one id apart, left and right reach.
A_SCHEMA = pa.schema([("h", pa.int64()), ("g", pa.int64()), ("did", pa.int64()), ("pk", pa.int64()), ("cover", pa.binary())])


def tag(raw: bytes) -> int:
    return xxhash.xxh64_intdigest(raw, 5) & 0xFFFF


def unpack(pk: np.ndarray):
    """(place, row tag, left, right)."""
    return pk >> 32, (pk >> 16) & 0xFFFF, (pk >> 8) & 0xFF, pk & 0xFF


def merge(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The union of ranges as sorted ranges that do not touch."""
    if not len(lo):
        return lo, hi
    order = np.argsort(lo, kind="stable")
    lo, top = lo[order], np.maximum.accumulate(hi[order])
    new = np.ones(len(lo), bool)
    new[1:] = lo[1:] > top[:-1]
    at = np.flatnonzero(new)
    return lo[at], top[np.append(at[1:], len(lo)) - 1]


def same(*cols: np.ndarray) -> np.ndarray:
    """Whether each row equals the one before."""
    out = np.zeros(len(cols[0]), bool)
    if len(out):
        out[1:] = np.logical_and.reduce([c[1:] == c[:-1] for c in cols])
    return out


def sample(batches):
    """(did, text) -> first digits: rows (h, g, did, pk) of sampled suffixes, and rows (h, did, pk, cover).

    Of the suffixes of a batch that agree in their whole stretch only the first goes on; for the others it is already
    certain that the stretch starts earlier, so it goes with their document as covered ranges. A passage that a third
    of all documents share is thus one row a batch before the shuffle.
    """
    for batch in batches:
        texts = [encode(t) for t in batch.column("text").to_pylist()]
        dids = np.array(batch.column("did").to_pylist(), np.int64)
        tags = np.array([tag(t) for t in texts], np.int64)
        doc, place, h, g, left, right = anchors(texts)
        h, g, did = h.view(np.int64), g.view(np.int64), dids[doc]
        pk = place << 32 | tags[doc] << 16 | left << 8 | right
        order = np.lexsort((place, tags[doc], did, g, h))
        h, g, did, pk = h[order], g[order], did[order], pk[order]
        again = same(h, g)  # not the first of its stretch in this batch
        first = np.maximum.accumulate(np.where(again, 0, np.arange(len(h)))) if len(h) else np.empty(0, int)
        itself = (did == did[first]) & (pk >> 16 == pk[first] >> 16)  # a repeated row is no earlier start
        dup = again & ~itself
        keep = ~again
        yield from _rows(h[keep], g[keep], did[keep], pk[keep])
        # covered ranges, merged by document
        place, row, left, right = unpack(pk[dup])
        owner = did[dup]
        order = np.lexsort((place, row, owner))
        owner, row, lo, hi = owner[order], row[order], (place - left)[order], (place + right)[order]
        cuts = np.flatnonzero(~same(owner, row))
        ends = np.append(cuts[1:], len(owner))
        n = len(cuts)
        if n:
            blobs = []
            for a, b in zip(cuts.tolist(), ends.tolist()):
                m = merge(lo[a:b], hi[a:b])
                blobs.append(np.stack(m, 1).astype("<i8").tobytes())
            d, t = owner[cuts], row[cuts]
            yield pa.RecordBatch.from_arrays([pa.array(mixed(d.view(np.uint64)).view(np.int64)), pa.array(np.zeros(n, np.int64)), pa.array(d), pa.array(t << 16), pa.array(blobs, pa.binary())], schema=A_SCHEMA)


def _rows(h, g, did, pk):
    for at in range(0, len(h), 200_000):
        s = slice(at, at + 200_000)
        n = len(h[s])
        yield pa.RecordBatch.from_arrays([pa.array(h[s]), pa.array(g[s]), pa.array(did[s]), pa.array(pk[s]), pa.nulls(n, pa.binary())], schema=A_SCHEMA)


R_SCHEMA = pa.schema([("h", pa.int64()), ("did", pa.int64()), ("tag", pa.int64()), ("lo", pa.int64()), ("hi", pa.int64()), ("pk", pa.int64())])


def sort_out(batches):
    """Rows sorted by (h, g, did, place) -> covered ranges (did, tag, lo, hi) and open suffixes (h, did, tag, pk).

    One pass over the sorted suffixes, whatever the size of a bucket: of equal stretches all but the first are
    covered. A bucket with one stretch is done; the first of each stretch in a bucket with several stays open, since
    stretches that differ may still share shorter strings.
    """
    last = None  # (h, g, did, pk >> 16) of the first row of the latest stretch
    pending = None  # that row, while it is its bucket's only stretch
    for batch in batches:
        cover = batch.column("cover")
        plain = np.array(cover.is_null().to_numpy(zero_copy_only=False))
        h, g, did, pk = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("h", "g", "did", "pk"))
        held = np.flatnonzero(~plain)
        if len(held):
            for i in held.tolist():
                m = np.frombuffer(cover[i].as_py(), "<i8").reshape(-1, 2)
                yield _ranges(np.zeros(len(m), np.int64), np.full(len(m), did[i]), np.full(len(m), (pk[i] >> 16) & 0xFFFF), m[:, 0], m[:, 1], np.full(len(m), -1))
        h, g, did, pk = h[plain], g[plain], did[plain], pk[plain]
        n = len(h)
        if not n:
            continue
        again, same_h = same(h, g), same(h)
        if last is not None:
            same_h[0] = h[0] == last[0]
            again[0] = same_h[0] and g[0] == last[1]
        first = np.maximum.accumulate(np.where(again, -1, np.arange(n)))
        carried = first < 0
        base = np.maximum(first, 0)
        f_did, f_row = did[base].copy(), (pk >> 16)[base].copy()
        if last is not None:
            f_did[carried], f_row[carried] = last[2], last[3]
        dup = again & ~((did == f_did) & (pk >> 16 == f_row))
        place, row, left, right = unpack(pk[dup])
        yield _ranges(np.zeros(len(place), np.int64), did[dup], row, place - left, place + right, np.full(len(place), -1))
        starts = np.flatnonzero(~again)
        if len(starts):
            follows = same_h[starts]  # not the first stretch of its bucket
            followed = np.append(follows[1:], False)
            if pending is not None and follows[0]:
                yield _open(*pending)
            out = follows | followed
            yield _open(h[starts[out]], did[starts[out]], pk[starts[out]])
            z = starts[-1]
            pending = None if follows[-1] else (h[z : z + 1], did[z : z + 1], pk[z : z + 1])
            last = (h[z], g[z], did[z], pk[z] >> 16)


def _ranges(*cols):
    return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in cols], schema=R_SCHEMA)


def _open(h, did, pk):
    zero = np.zeros(len(h), np.int64)
    return _ranges(h, did, (pk >> 16) & 0xFFFF, zero, zero, pk)


def packed(batches):
    """(doc_id, did, text) -> (doc_id, did, tag, z): texts compressed for the shuffle."""
    press = zstandard.ZstdCompressor(level=3)
    for batch in batches:
        texts = [encode(t) for t in batch.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), batch.column("did"), pa.array([tag(t) for t in texts], pa.int64()), pa.array([press.compress(t) for t in texts], pa.binary())],
            names=["doc_id", "did", "tag", "z"],
        )


def contexts(batches):
    """(did, tag, z, open: [(h, pk)]) -> (h, did, pk, bytes): the stretch of each open suffix."""
    unpress = zstandard.ZstdDecompressor()
    for batch in batches:
        out = ([], [], [], [])
        for did, z, suffixes in zip(batch.column("did").to_pylist(), batch.column("z").to_pylist(), batch.column("open").to_pylist()):
            raw = unpress.decompress(z)
            for s in suffixes:
                pk = s["pk"]
                p, left, right = pk >> 32, (pk >> 8) & 0xFF, pk & 0xFF
                out[0].append(s["h"])
                out[1].append(did)
                out[2].append(pk)
                out[3].append(raw[p - left : p + right])
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.binary()))], names=["h", "did", "pk", "bytes"])


def windows(did, pk):
    """All strings of open suffixes, one row a string: (index of the suffix, offset of the suffix in the string, start in
    the text, start in the joined stretches)."""
    place, _, left, right = unpack(pk)
    size = left + right
    begin = np.cumsum(size) - size
    n = size - WINDOW + 1
    who = np.repeat(np.arange(len(did)), n)
    off = np.arange(len(who)) - np.repeat(np.cumsum(n) - n, n)
    return who, left[who] - off, place[who] - left[who] + off, begin[who] + off


def strings(did, pk, stretch):
    """The strings of open suffixes with a hash of each: (index of the suffix, key, start)."""
    who, offset, start, a = windows(did, pk)
    with np.errstate(over="ignore"):
        hashed = Ranges(LETTERS[np.frombuffer(b"".join(stretch), np.uint8)])(a, a + WINDOW)
        key = mixed(hashed ^ mixed((offset + 1).astype(np.uint64))).view(np.int64)
    return who, key, start


def settle(batches):
    """Rows (h, did, pk, bytes) sorted by h, of buckets of bounded size -> covered ranges, by radix passes over bytes."""
    held = None
    for batch in batches:
        rows = [batch.column(c) for c in ("h", "did", "pk", "bytes")]
        cols = [np.array(rows[i].to_numpy(zero_copy_only=False), np.int64) for i in range(3)] + [np.array(rows[3].to_pylist(), object)]
        if held is not None:
            cols = [np.concatenate(x) for x in zip(held, cols)]
        if not len(cols[0]):
            continue
        stay = cols[0] == cols[0][-1]
        held = [c[stay] for c in cols]
        yield from _settle(*[c[~stay] for c in cols])
    if held is not None:
        yield from _settle(*held)


def radix_groups(raw: np.ndarray, at: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Windows raw[a : a + WINDOW] that are equal, byte by byte, to another of their group: (indices, group numbers),
    groups together.

    A radix sort, most significant digit first, eight bytes a pass and no further than WINDOW: each pass orders the
    windows of a group by their next digit and cuts the group where it changes; what is alone is done. Groups that are
    left after the last pass are exactly the repeated windows.
    """
    wide = np.zeros(len(raw) - 7, np.uint64) if len(raw) >= 8 else np.zeros(0, np.uint64)
    for j in range(8):
        wide = wide << np.uint64(8) | raw[j : len(raw) - 7 + j]
    idx, group = np.arange(len(at)), group.astype(np.int64)
    digits = [*range(0, WINDOW - 7, 8), WINDOW - 8]  # the last one overlaps the one before it
    for shift in [None, *digits]:
        if not len(idx):
            break
        digit = np.zeros(len(idx), np.uint64) if shift is None else wide[at[idx] + shift]
        order = np.lexsort((digit, group))
        idx, group, digit = idx[order], group[order], digit[order]
        new = ~same(group, digit)
        number = np.cumsum(new) - 1
        together = np.bincount(number)[number] > 1
        idx, group = idx[together], number[together]
    return idx, group


def _settle(h, did, pk, stretch):
    at = 0
    while at < len(h):  # slices of whole buckets
        upto = min(len(h), at + 8192)
        while upto < len(h) and h[upto] == h[upto - 1]:
            upto += 1
        part = slice(at, upto)
        at = upto
        who, offset, start, a = windows(did[part], pk[part])
        if not len(who):
            continue
        # equal windows have their sampled suffix at the same offset
        bucket = np.cumsum(~same(h[part])) - 1
        idx, group = radix_groups(np.frombuffer(b"".join(stretch[part]), np.uint8), a, bucket[who] * (WINDOW + 1) + offset)
        if not len(idx):
            continue
        d, row = did[part][who], ((pk[part] >> 16) & 0xFFFF)[who]
        order = np.lexsort((start[idx], row[idx], d[idx], group))
        dup = np.zeros(len(who), bool)
        dup[idx[order]] = same(group[order])
        i = np.flatnonzero(dup)
        if len(i):  # neighbouring strings of one suffix are one range
            new = np.ones(len(i), bool)
            new[1:] = (who[i][1:] != who[i][:-1]) | (start[i][1:] != start[i][:-1] + 1)
            first = np.flatnonzero(new)
            end = np.append(first[1:], len(i)) - 1
            yield pa.RecordBatch.from_arrays([pa.array(d[i[first]]), pa.array(row[i[first]]), pa.array(start[i[first]]), pa.array(start[i[end]] + WINDOW)], names=["did", "tag", "lo", "hi"])


#: Strings of a suffix that are dealt together in a crowded bucket, and the bytes that all of them have.
STEP = 23
CORE = WINDOW - STEP + 1


def deal_again(batches):
    """Rows (h, did, pk, bytes) of crowded buckets -> the same strings, dealt by a longer digit: (h, did, pk, bytes).

    STEP strings that follow each other have CORE bytes in common, the first digit among them: a stretch goes, cut to
    those strings, to the bucket of each of its cores. Equal strings have equal cores at equal offsets.
    """
    for batch in batches:
        h, did, pk = (np.array(batch.column(c).to_numpy(zero_copy_only=False), np.int64) for c in ("h", "did", "pk"))
        stretch = batch.column("bytes").to_pylist()
        place, row, left, right = unpack(pk)
        begin = np.cumsum(left + right) - left - right
        with np.errstate(over="ignore"):
            hashed = Ranges(LETTERS[np.frombuffer(b"".join(stretch), np.uint8)]) if stretch else None
            for first in range(0, REACH, STEP):
                # offsets of the suffix in a string
                least, most = np.maximum(first, WINDOW - right), np.minimum(first + STEP - 1, left)
                i = np.flatnonzero(least <= most)
                if not len(i):
                    continue
                least, most = least[i], most[i]
                a = begin[i] + left[i] - first
                key = mixed(hashed(a, a + CORE) ^ mixed(np.full(len(i), first + 1, np.uint64))).view(np.int64)
                cut_to = [stretch[j][m:n] for j, m, n in zip(i.tolist(), (left[i] - most).tolist(), (left[i] - least + WINDOW).tolist())]
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(did[i]), pa.array(place[i] << 32 | row[i] << 16 | most << 8 | WINDOW - least), pa.array(cut_to, pa.binary())], names=["h", "did", "pk", "bytes"])


def spread(batches):
    """Rows (h, did, pk, bytes) of crowded buckets -> (h, key, did, tag, lo): one row a string."""
    for batch in batches:
        h, did, pk = (np.array(batch.column(c).to_numpy(zero_copy_only=False), np.int64) for c in ("h", "did", "pk"))
        stretch = batch.column("bytes").to_pylist()
        for at in range(0, len(h), 4096):
            s = slice(at, at + 4096)
            who, key, start = strings(did[s], pk[s], stretch[s])
            yield pa.RecordBatch.from_arrays([pa.array(h[s][who]), pa.array(key), pa.array(did[s][who]), pa.array(((pk[s] >> 16) & 0xFFFF)[who]), pa.array(start)], names=["h", "key", "did", "tag", "lo"])


def cut(batches):
    """(doc_id, z, covers) -> (doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept): covered bytes taken out."""
    unpress = zstandard.ZstdDecompressor()
    for batch in batches:
        rows = []
        for z, covers in zip(batch.column("z").to_pylist(), batch.column("covers").to_pylist()):
            raw = unpress.decompress(z)
            lo, hi = merge(np.array([c["lo"] for c in covers or ()], np.int64), np.array([c["hi"] for c in covers or ()], np.int64))
            edges = [0, *np.stack([lo, hi], 1).ravel().tolist(), len(raw)]
            kept = b"".join(raw[a:b] for a, b in zip(edges[0::2], edges[1::2]))
            rows.append((len(raw), len(raw) - len(kept), len(lo), hashlib.sha256(kept).hexdigest(), kept))
        cols = list(zip(*rows)) if rows else [[]] * 5
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])
