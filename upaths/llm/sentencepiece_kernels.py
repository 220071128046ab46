"""Python kernels of piece encoding: lattice search over a vocabulary, n-best by A*, decoding."""

from __future__ import annotations

import hashlib
import heapq
import itertools
import math
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SPACE = "▁"
#: Stands for a literal U+2581 while spaces are written as it: a lone surrogate, which no text holds.
LITERAL = "\ud800"
#: Score of what cannot be, and the loss where there is no second way.
NEVER, NONE = -(2**50), 2**50
#: Chunks longer than this are searched one by one; texts are taken in slices of about so many characters.
LONG, SLICE = 48, 500_000
#: Chunks whose segmentation is remembered, and those whose n best are.
CACHE, WAYS = 100_000, 20_000
#: Bits of the hash that mark the beginnings of pieces.
MARKS = 18
#: Characters that one block of arrays holds.
BLOCK = 75_000
BASE = np.uint64(0x9E3779B97F4A7C15)


class Vocabulary:
    """Pieces with whole-number scores (micro-nats), ids, byte pieces, and hash tables by length."""

    def __init__(self, model: bytes, rank_scores: bool | None = None):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        names = [sp.id_to_piece(i) for i in range(sp.get_piece_size())]
        usual = [i for i in range(len(names)) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) or sp.is_byte(i))]
        raw = {i: sp.get_score(i) for i in usual}
        if rank_scores is None:  # merge ranks count down in ones; log-probabilities do not
            rank_scores = all(float(s).is_integer() for s in raw.values())
        value = (lambda s: -math.log(2.0 - s)) if rank_scores else float
        self.pieces = {names[i]: (i, round(value(raw[i]) * 1e6)) for i in usual}
        self.bytes = {int(names[i][3:5], 16): i for i in range(len(names)) if sp.is_byte(i)}
        self.unknown_id = sp.unk_id()
        self.unknown = min(s for _, s in self.pieces.values()) - 10_000_000
        self.longest = max(map(len, self.pieces))
        self.out = [b""] * len(names)
        for name, (i, _) in self.pieces.items():
            self.out[i] = name.replace(SPACE, " ").encode()
        for b, i in self.bytes.items():
            self.out[i] = bytes([b])
        inner = {c for p in self.pieces for c in p[1:]}
        joins = any(re.search(f"[^{SPACE}]{SPACE}", p) for p in self.pieces)
        # a chunk may end before a run of spaces, and around a line end, only if no piece crosses there
        if joins:
            self.chunk = re.compile(r"[\s\S]+")
        elif "\n" in inner or any(p.startswith("\n") and len(p) > 1 for p in self.pieces):
            self.chunk = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")
        else:
            self.chunk = re.compile(f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n+")
        self.tables, self.starts = self._tables()

    def _tables(self):
        """By length: (sorted hashes, scores, ids) of the pieces, and marks at the hashes of all beginnings of pieces."""
        names = sorted(self.pieces, key=len)
        size = np.array([len(x) for x in names])
        code = np.frombuffer("".join(names).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
        first = np.cumsum(size) - size
        value = np.array([self.pieces[x][1] for x in names], np.int32)
        ident = np.array([self.pieces[x][0] for x in names], np.int32)
        tables, starts, h = {}, {}, np.zeros(len(names), np.uint64)
        for k in range(1, self.longest + 1):
            a, b = np.searchsorted(size, [k, k + 1])
            with np.errstate(over="ignore"):
                h[a:] = h[a:] * BASE + code[first[a:] + k - 1]
            starts[k] = np.zeros(1 << MARKS, bool)
            starts[k][h[a:] >> np.uint64(64 - MARKS)] = True
            if a < b:
                by = a + np.argsort(h[a:b])
                tables[k] = (h[by], value[by], ident[by])
        return tables, starts

    def spell(self, char: str) -> list[int]:
        """Byte pieces of a character that has no piece, or the unknown id where the model has none."""
        raw = (SPACE if char == LITERAL else char).encode()
        return [self.bytes[b] for b in raw] if all(b in self.bytes for b in raw) else [self.unknown_id]

    def edges(self, text: str, end: int):
        """(start, score) of each piece that ends at `end`."""
        found = False
        for start in range(max(0, end - self.longest), end):
            hit = self.pieces.get(text[start:end])
            if hit:
                found = found or start == end - 1
                yield start, hit[1]
        if not found:
            yield end - 1, self.unknown

    def ids(self, text: str, cuts: list[int]) -> list[int]:
        out = []
        for a, b in zip(cuts, cuts[1:]):
            hit = self.pieces.get(text[a:b])
            out += [hit[0]] if hit else self.spell(text[a:b])
        return out


def forward(v: Vocabulary, text: str) -> tuple[list[int], list[int]]:
    """Best score of each prefix, and the start of its last piece (the longest among equals)."""
    best, back = [0], [0]
    for end in range(1, len(text) + 1):
        score, start = max((best[a] + s, -a) for a, s in v.edges(text, end))
        best.append(score)
        back.append(-start)
    return best, back


def n_best(v: Vocabulary, text: str, n: int) -> list[tuple[int, list[int]]]:
    """The n best segmentations (score, cut points), best first: A* from the end back to the start.

    The forward scores are the exact cost to go of a suffix, so hypotheses leave the heap in their final order and the
    n-th to reach the start is the n-th best.
    """
    best, _ = forward(v, text)
    heap, made = [(-best[-1], 0, len(text), 0, None)], 0
    out: list[tuple[int, list[int]]] = []
    while heap and len(out) < n:
        _, _, at, score, later = heapq.heappop(heap)
        if at == 0:
            cuts = [0]
            while later is not None:
                cut, later = later
                cuts.append(cut)
            out.append((score, cuts))
            continue
        for start, s in v.edges(text, at):
            made -= 1  # of equals, the one made last: straight on to the start
            heapq.heappush(heap, (-(best[start] + s + score), made, start, score + s, (at, later)))
    return out


def scan(v: Vocabulary, text: str) -> tuple[list[int], int]:
    """Ids of the best segmentation, and the loss of the second best (NONE if there is no second): one chunk at a time."""
    best, back = forward(v, text)
    n = len(text)
    cuts = [n]
    while cuts[-1]:
        cuts.append(back[cuts[-1]])
    cuts.reverse()
    on = set(zip(cuts, cuts[1:]))
    rest = [NEVER] * n + [0]
    second = NEVER
    for end in range(n, 0, -1):
        for start, s in v.edges(text, end):
            rest[start] = max(rest[start], rest[end] + s)
            if (start, end) not in on:
                second = max(second, best[start] + s + rest[end])
    return v.ids(text, cuts), NONE if second <= NEVER // 2 else best[n] - second


def ragged(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The stretches of flat that begin at start, one after the other."""
    shift = start - (np.cumsum(size) - size)
    return flat[np.arange(int(size.sum())) + np.repeat(shift, size)]


def scan_many(v: Vocabulary, chunks: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """scan() of many short chunks at once, as (ids of all, number of ids, loss): numpy over all chunks, position by
    position.

    Longest chunks first, so that those still running at a position are a leading slice.
    """
    size = np.array([len(c) for c in chunks], np.int64)
    order = np.argsort(-size, kind="stable")
    upto, at = np.cumsum(size[order]), 0
    flats, counts, gaps = [np.empty(0, np.int32)], np.zeros(len(chunks), np.int64), np.zeros(len(chunks), np.int64)
    while at < len(order):
        end = min(len(order), int(np.searchsorted(upto, (upto[at - 1] if at else 0) + BLOCK)) + 1)
        part = order[at:end]
        flat, counts[part], gaps[part] = _scan_block(v, [chunks[i] for i in part.tolist()], size[part])
        flats.append(flat)
        at = end
    start = np.empty(len(chunks), np.int64)
    start[order] = np.cumsum(counts[order]) - counts[order]
    return ragged(np.concatenate(flats), start, counts), counts, gaps


def _scan_block(v: Vocabulary, chunks: list[str], size: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Characters lie position by position, those of all chunks that reach it side by side in the order of the chunks."""
    code = np.frombuffer("".join(chunks).encode("utf-32-le", "surrogatepass"), np.uint32)
    many, most = len(chunks), int(size[0])
    live = np.searchsorted(-size, -np.arange(1, most + 1), side="right")  # chunks that have a character at a position
    row = np.concatenate([[0], np.cumsum(live)])
    n, longest = int(row[-1]), min(v.longest, most)
    pos = np.repeat(np.arange(most), live)
    of = np.arange(n) - row[pos]
    code = code[(np.cumsum(size) - size)[of] + pos].astype(np.uint64) + np.uint64(1)
    after = np.where(pos + 1 < size[of], row[pos + 1] + of, -1)
    score = np.full((longest + 1, n), NEVER, np.int64)
    ident = np.full((longest + 1, n), -1, np.int32)
    hits, some = {}, np.zeros((longest + 1, most), bool)
    where = at = np.arange(n)
    h = np.zeros(n, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(1, longest + 1):
            if k > 1:
                at = after[at]
                inside = at >= 0
                where, at, h = where[inside], at[inside], h[inside]
            h = h * BASE + code[at]
            begun = v.starts[k][h >> np.uint64(64 - MARKS)]  # where no piece begins so, no longer one does
            where, at, h = where[begun], at[begun], h[begun]
            if k in v.tables:
                keys, scores, ids = v.tables[k]
                slot = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
                hit = keys[slot] == h
                hits[k], slot = where[hit], slot[hit]
                score[k, hits[k]], ident[k, hits[k]] = scores[slot], ids[slot]
                some[k, pos[hits[k]]] = True
    score[1, ident[1] < 0] = v.unknown
    hits[1] = np.arange(n)
    # node p of a chunk is before its character p: one node more than characters
    node = np.concatenate([[0, many], many + np.cumsum(live)])
    best, rest = np.full(n + many, NEVER, np.int64), np.full(n + many, NEVER, np.int64)
    pick = np.zeros(n + many, np.int8)
    last = node[size] + np.arange(many)
    best[:many] = rest[last] = 0
    for p in range(1, most + 1):
        m = live[p - 1]
        top, arg = best[node[p - 1] : node[p - 1] + m] + score[1, row[p - 1] : row[p - 1] + m], np.ones(m, np.int8)
        for k in range(2, min(p, longest) + 1):
            if some[k, p - k]:
                value = best[node[p - k] : node[p - k] + m] + score[k, row[p - k] : row[p - k] + m]
                arg[value >= top] = k
                np.maximum(top, value, out=top)
        best[node[p] : node[p] + m], pick[node[p] : node[p] + m] = top, arg
    for p in range(most - 1, -1, -1):
        m = live[p]
        top = rest[node[p + 1] : node[p + 1] + m] + score[1, row[p] : row[p] + m]
        for k in range(2, min(most - p, longest) + 1):
            if some[k, p]:
                m = live[p + k - 1]
                np.maximum(top[:m], rest[node[p + k] : node[p + k] + m] + score[k, row[p] : row[p] + m], out=top[:m])
        rest[node[p] : node[p] + live[p]] = top
    # walk back along the best paths, all chunks in step
    on, place, going = np.zeros(n, np.int8), size.copy(), np.arange(many)
    while len(going):
        k = pick[node[place[going]] + going]
        place[going] -= k
        on[row[place[going]] + going] = k
        going = going[place[going] > 0]
    second = np.full(n, NEVER, np.int64)
    for k, i in hits.items():
        i = i[on[i] != k]
        second[i] = np.maximum(second[i], best[node[pos[i]] + of[i]] + score[k, i] + rest[node[pos[i] + k] + of[i]])
    loss = second[:many].copy()
    for p in range(1, most):
        np.maximum(loss[: live[p]], second[row[p] : row[p + 1]], out=loss[: live[p]])
    gap = np.where(loss <= NEVER // 2, NONE, best[last] - loss)
    used = np.flatnonzero(on)
    used = used[np.argsort(of[used], kind="stable")]  # chunk by chunk, positions ascend
    ids, width = ident[on[used], used], np.ones(len(used), np.int64)
    bare = np.flatnonzero(ids < 0)
    if len(bare):
        spelt = [v.spell(chr(c)) for c in (code[used[bare]] - np.uint64(1)).tolist()]
        width[bare] = [len(x) for x in spelt]
        wide = np.repeat(ids, width)
        wide[np.repeat(ids < 0, width)] = np.concatenate(spelt)
        ids = wide
    return ids, np.bincount(of[used], width, many).astype(np.int64), gap


def best_sums(options: list[list[int]], n: int) -> list[tuple[int, tuple[int, ...]]]:
    """The n smallest sums of one loss from each ascending list, with the indices chosen."""
    first = (0,) * len(options)
    heap, seen, out = [(sum(o[0] for o in options), first)], {first}, []
    while heap and len(out) < n:
        total, pick = heapq.heappop(heap)
        out.append((total, pick))
        for i, o in enumerate(options):
            if pick[i] + 1 < len(o):
                further = (*pick[:i], pick[i] + 1, *pick[i + 1 :])
                if further not in seen:
                    seen.add(further)
                    heapq.heappush(heap, (total - o[pick[i]] + o[pick[i] + 1], further))
    return out


class Numbered(dict):
    """Chunks numbered as they are first asked for."""

    def __missing__(self, chunk):
        self[chunk] = n = len(self)
        return n


class Memory:
    """Ids and losses of chunks, in flat arrays."""

    def __init__(self):
        self.number, self.flat = Numbered(), np.empty(0, np.int32)
        self.start, self.size, self.gap = (np.empty(0, np.int64) for _ in range(3))

    def add(self, flat: np.ndarray, size: np.ndarray, gap: np.ndarray) -> None:
        self.start = np.concatenate([self.start, len(self.flat) + np.cumsum(size) - size])
        self.flat, self.size, self.gap = np.concatenate([self.flat, flat]), np.concatenate([self.size, size]), np.concatenate([self.gap, gap])


class Encoder:
    """Remembers the chunks of the texts since it last had CACHE / 2 of them, and those it had then: what is used stays."""

    def __init__(self, v: Vocabulary, n: int):
        self.v, self.n, self.now, self.old, self.ways = v, n, Memory(), Memory(), {}

    def learn(self, chunks) -> np.ndarray:
        """Numbers of the chunks, in order, after all of them are searched."""
        if len(self.now.number) > CACHE // 2:
            self.old, self.now = self.now, Memory()
        known = len(self.now.number)
        numbers = np.fromiter(map(self.now.number.__getitem__, chunks), np.int64)
        new = list(itertools.islice(self.now.number, known, None))
        was = np.array([self.old.number.get(c, -1) for c in new], np.int64)
        had = was[was >= 0]
        sure = [c for c, i in zip(new, was.tolist()) if i < 0]
        short, long = [c for c in sure if len(c) <= LONG], [c for c in sure if len(c) > LONG]
        found = [(ragged(self.old.flat, self.old.start[had], self.old.size[had]), self.old.size[had], self.old.gap[had]), scan_many(self.v, short)]
        if long:
            each = [scan(self.v, c) for c in long]
            found.append((np.array([i for ids, _ in each for i in ids], np.int32), np.array([len(ids) for ids, _ in each]), np.array([gap for _, gap in each])))
        # kept, short and long ones, back in the order of their numbers
        kind = np.where(was >= 0, 0, [1 if len(c) <= LONG else 2 for c in new])
        order = np.argsort(np.argsort(kind, kind="stable"))
        flat, size, gap = (np.concatenate(x) for x in zip(*found))
        start = np.cumsum(size) - size
        self.now.add(ragged(flat, start[order], size[order]), size[order], gap[order])
        return numbers

    def ids(self, numbers: np.ndarray) -> np.ndarray:
        return ragged(self.now.flat, self.now.start[numbers], self.now.size[numbers])

    def options(self, chunk: str) -> list[tuple[int, bytes]]:
        """(loss, ids) of a chunk's best ways, the remembered best one first."""
        if chunk not in self.ways:
            if len(self.ways) > WAYS:
                self.ways.clear()
            ways = n_best(self.v, chunk, self.n)
            top = self.ids(np.array([self.now.number[chunk]])).tobytes()
            rows = [(ways[0][0] - s, np.array(self.v.ids(chunk, cuts), np.int32).tobytes()) for s, cuts in ways]
            rows = [(0, top)] + [r for r in rows if r[1] != top]
            self.ways[chunk] = rows[: self.n]
        return self.ways[chunk]

    def others(self, chunks: list[str], numbers: np.ndarray) -> list[tuple[int, list[tuple[int, int, bytes]]]]:
        """The next best segmentations of a text as (loss, [(chunk, option, ids)]).

        The n best of a text change only chunks among the n - 1 whose second best loses least: each of those alone
        already gives a better text than any change elsewhere.
        """
        gaps = self.now.gap[numbers]
        m = min(self.n - 1, len(gaps))
        if m <= 0:
            return []
        near = np.argpartition(gaps, m - 1)[:m] if m < len(gaps) else np.arange(len(gaps))
        near = sorted(i for i in near.tolist() if gaps[i] < NONE)
        options = [self.options(chunks[i]) for i in near]
        more = []
        for loss, pick in best_sums([[o[0] for o in os] for os in options], self.n)[1:]:
            more.append((int(loss), [(i, k, options[j][k][1]) for j, (i, k) in enumerate(zip(near, pick)) if k]))
        return more

    def encode(self, chunks: list[str]) -> tuple[bytes, list[tuple[int, list[tuple[int, int, bytes]]]]]:
        """Ids of a learnt text's best segmentation, and its next best ones."""
        numbers = np.array([self.now.number[c] for c in chunks], np.int64)
        return self.ids(numbers).tobytes(), self.others(chunks, numbers)


def chunks_of(v: Vocabulary, text: str | None) -> list[str]:
    return v.chunk.findall(SPACE + text.replace(SPACE, LITERAL).replace(" ", SPACE)) if text else []


def encoded(model: bytes, n: int):
    """(doc_id, text) -> (doc_id, ids, losses, changes): changes are, by next best way, chunk index and ids."""
    kind = pa.list_(pa.struct([("loss", pa.int64()), ("changes", pa.list_(pa.struct([("chunk", pa.int32()), ("ids", pa.list_(pa.int32()))])))]))

    def run(batches):
        enc = Encoder(Vocabulary(model), n)
        for batch in batches:
            column = batch.column("text")
            size = pc.fill_null(pc.utf8_length(column), 0).to_pylist()
            at = 0
            while at < len(size):
                upto, chars = at, 0
                while upto < len(size) and (upto == at or chars + size[upto] <= SLICE):
                    chars += size[upto]
                    upto += 1
                split = [chunks_of(enc.v, t) for t in column.slice(at, upto - at).to_pylist()]
                sizes = np.array([len(cs) for cs in split], np.int64)
                numbers = enc.learn(itertools.chain.from_iterable(split))
                ends = np.concatenate([[0], np.cumsum(sizes)])
                offsets = np.concatenate([[0], np.cumsum(enc.now.size[numbers])])[ends]
                flat = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(enc.ids(numbers), pa.int32()))
                rows = [enc.others(cs, numbers[a:b]) for cs, a, b in zip(split, ends[:-1].tolist(), ends[1:].tolist())]
                more = [[{"loss": loss, "changes": [{"chunk": i, "ids": np.frombuffer(b, np.int32).tolist()} for i, _, b in cs]} for loss, cs in r] for r in rows]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(at, upto - at), flat, pa.array(more, kind), pa.array(sizes, pa.int32())], names=["doc_id", "ids", "others", "n_chunks"])
                at = upto

    return run


def decode(v: Vocabulary, ids: np.ndarray) -> str:
    """The text of ids: pieces' bytes joined, without the space that encoding puts first."""
    return b"".join([v.out[i] for i in ids.tolist()])[1:].decode("utf-8", "replace")


def digests(model: bytes):
    """(doc_id, ids, others) -> counts and digests, from the decoded text."""

    def run(batches):
        v = Vocabulary(model)
        for batch in batches:
            ids = batch.column("ids")
            offsets, values = ids.offsets.to_numpy(), ids.values.to_numpy(zero_copy_only=False)
            rows = []
            for a, b, more in zip(offsets[:-1], offsets[1:], batch.column("others").to_pylist()):
                one = values[a:b]
                rows.append((len(one), hashlib.sha256(one.astype("<i4").tobytes()).hexdigest(), hashlib.sha256(decode(v, one).encode()).hexdigest(), len(more) + 1, ",".join(str(m["loss"]) for m in more)))
            cols = list(zip(*rows)) if rows else [[]] * 5
            kinds = [pa.int64(), pa.string(), pa.string(), pa.int32(), pa.string()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["doc_id", "n_pieces", "ids_sha256", "decoded_sha256", "n_ways", "losses"])

    return run
