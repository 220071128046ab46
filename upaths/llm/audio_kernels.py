"""Python kernels of the media columns: telephony codecs, WAV containers, resampling, features."""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

RATE, TO_RATE = 8000, 16000
#: Payload bytes of a block, and the header that ADPCM puts before them: predictor, step index, spare byte.
BLOCK, HEADER = 192, 4
CODED = HEADER + BLOCK
#: Samples of an ADPCM block: the predictor, then two a byte.
PER_BLOCK = 1 + 2 * BLOCK
#: Payload bytes that are decoded, resampled and described together.
SLICE = 1 << 20
#: WAV format tags of the three telephony codecs (fixed values).
TAGS = {"alaw": 6, "mulaw": 7, "ima_adpcm": 17}
PCM = 1
#: ADPCM step-index moves by the code's three low bits (fixed values).
INDEX_MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8], np.int64)


#: ADPCM step sizes (fixed values).
STEPS = np.array(
    [7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118,
     130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060,
     1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484,
     7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767],
    np.int64,
)


def mulaw_table() -> np.ndarray:
    u = ~np.arange(256) & 0xFF
    magnitude = (((u & 0x0F) << 3) + 0x84 << ((u & 0x70) >> 4)) - 0x84
    return np.where(u & 0x80, -magnitude, magnitude).astype(np.int16)


def alaw_table() -> np.ndarray:
    a = np.arange(256) ^ 0x55
    part, exponent = (a & 0x0F) << 4, (a & 0x70) >> 4
    magnitude = np.where(exponent == 0, part + 8, (part + 0x108) << np.maximum(exponent - 1, 0))
    return np.where(a & 0x80, magnitude, -magnitude).astype(np.int16)


MULAW, ALAW = mulaw_table(), alaw_table()


def _moves() -> tuple[np.ndarray, np.ndarray]:
    """What a 4-bit code does at a step index, as tables over index * 16 + code: change of the sample, next index."""
    index, code = np.divmod(np.arange(16 * len(STEPS)), 16)
    step = STEPS[index]
    size = (step >> 3) + np.where(code & 4, step, 0) + np.where(code & 2, step >> 1, 0) + np.where(code & 1, step >> 2, 0)
    after = np.clip(index + INDEX_MOVES[code & 7], 0, len(STEPS) - 1)
    return np.where(code & 8, -size, size).astype(np.int32), (after * 16).astype(np.int32)


CHANGE, AFTER = _moves()


def wrap(codec: str, data: bytes) -> bytes:
    """The payload as the codec's bytes: as they are, or in ADPCM blocks that each begin at silence and the least step."""
    if codec != "ima_adpcm":
        return data
    blocks = np.zeros((len(data) // BLOCK, CODED), np.uint8)
    blocks[:, HEADER:] = np.frombuffer(data, np.uint8).reshape(-1, BLOCK)
    return blocks.tobytes()


def unwrap(codec: str, coded: bytes) -> bytes:
    if codec != "ima_adpcm":
        return coded
    return np.frombuffer(coded, np.uint8).reshape(-1, CODED)[:, HEADER:].tobytes()


def decode_adpcm(coded: bytes) -> np.ndarray:
    """PCM of whole blocks, of one text or of many: the loop runs over the samples of a block, numpy over all blocks."""
    raw = np.frombuffer(coded, np.uint8).reshape(-1, CODED)
    value = np.ascontiguousarray(raw[:, 0:2]).view("<i2")[:, 0].astype(np.int32)
    state = np.minimum(raw[:, 2], len(STEPS) - 1).astype(np.int32) * 16
    codes = np.ascontiguousarray(raw[:, HEADER:].T)  # a row holds one byte of every block
    out = np.empty((PER_BLOCK, len(raw)), np.int16)
    out[0] = value
    at = np.empty_like(state)
    for k, byte in enumerate(codes):
        for half, code in enumerate((byte & 15, byte >> 4)):
            np.add(state, code, out=at)
            np.add(value, CHANGE[at], out=value)
            np.minimum(value, 32767, out=value)
            np.maximum(value, -32768, out=value)
            state = AFTER[at]
            out[1 + 2 * k + half] = value
    return np.ascontiguousarray(out.T).reshape(-1)


def encode_mulaw(pcm: np.ndarray) -> bytes:
    """The nearest code of each sample, by the sorted expansion table."""
    order = np.argsort(MULAW, kind="stable")
    values = MULAW[order].astype(np.int32)
    middles = (values[1:] + values[:-1]) / 2
    return order[np.searchsorted(middles, pcm.astype(np.float64))].astype(np.uint8).tobytes()


def decode(codec: str, coded: bytes) -> np.ndarray:
    if codec == "ima_adpcm":
        return decode_adpcm(coded)
    return (MULAW if codec == "mulaw" else ALAW)[np.frombuffer(coded, np.uint8)]


def resample(pcm: np.ndarray, sizes: np.ndarray, rate: int, to: int) -> tuple[np.ndarray, np.ndarray]:
    """Sounds one after the other -> the same at another rate, and their new sizes.

    Linear interpolation at the new rate's times, in integers, so that every machine gets the same samples; the last
    sample of a sound is held.
    """
    sizes = np.asarray(sizes, np.int64)
    ends = np.cumsum(sizes)
    if to % rate == 0:  # a whole number of new samples for each old one
        k = to // rate
        x = pcm.astype(np.int32)
        rise = np.empty_like(x)
        np.subtract(x[1:], x[:-1], out=rise[:-1])
        rise[ends - 1] = 0
        out = np.empty((len(x), k), np.int16)
        for j in range(k):
            out[:, j] = x + rise * j // k
        return out.reshape(-1), sizes * k
    parts = []
    for end, size in zip(ends.tolist(), sizes.tolist()):
        x = pcm[end - size : end].astype(np.int64)
        i, part = np.divmod(np.arange(size * to // rate, dtype=np.int64) * rate, to)
        parts.append((x[i] + (x[np.minimum(i + 1, size - 1)] - x[i]) * part // to).astype(np.int16))
    return np.concatenate(parts), np.array([len(p) for p in parts], np.int64)


def to_wav(codec: str, coded: bytes, rate: int = RATE) -> bytes:
    tag = TAGS[codec]
    if codec == "ima_adpcm":
        fmt = struct.pack("<HHIIHHHH", tag, 1, rate, rate * CODED // PER_BLOCK, CODED, 4, 2, PER_BLOCK)
        n = len(coded) // CODED * PER_BLOCK
    else:
        fmt = struct.pack("<HHIIHHH", tag, 1, rate, rate, 1, 8, 0)
        n = len(coded)
    body = b"WAVEfmt " + struct.pack("<I", len(fmt)) + fmt + b"fact" + struct.pack("<II", 4, n) + b"data" + struct.pack("<I", len(coded)) + coded + b"\0" * (len(coded) & 1)
    return b"RIFF" + struct.pack("<I", len(body)) + body


def pcm_wav(pcm: np.ndarray, rate: int) -> bytes:
    data = pcm.astype("<i2", copy=False).tobytes()
    body = b"WAVEfmt " + struct.pack("<IHHIIHH", 16, PCM, 1, rate, rate * 2, 2, 16) + b"data" + struct.pack("<I", len(data)) + data
    return b"RIFF" + struct.pack("<I", len(body)) + body


def from_wav(wav: bytes) -> tuple[str, int, bytes]:
    """(codec, rate, the bytes of its data chunk) by walking the chunks."""
    if wav[:4] != b"RIFF" or wav[8:12] != b"WAVE":
        raise ValueError("not a WAV file")
    at, codec, rate = 12, "", 0
    names = {v: k for k, v in TAGS.items()} | {PCM: "pcm"}
    while at + 8 <= len(wav):
        kind, n = wav[at : at + 4], struct.unpack_from("<I", wav, at + 4)[0]
        if kind == b"fmt ":
            tag, _, rate = struct.unpack_from("<HHI", wav, at + 8)
            codec = names[tag]
        elif kind == b"data":
            return codec, rate, wav[at + 8 : at + 8 + n]
        at += 8 + n + (n & 1)
    raise ValueError("no data chunk")


def payload(text: str | None) -> tuple[bytes, int]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + b" " * (max(BLOCK, -(-len(raw) // BLOCK) * BLOCK) - len(raw)), len(raw)


def pick_codec(data: bytes) -> str:
    """A codec by the bytes alone, so that equal payloads get equal media."""
    return ("mulaw", "alaw", "ima_adpcm")[zlib.crc32(data) % 3]


def describe(pcm: np.ndarray, sizes: np.ndarray) -> list[str]:
    """Length, peak, mean level and zero crossings of each of the sounds that lie one after the other."""
    sizes = np.asarray(sizes, np.int64)
    begin = np.cumsum(sizes) - sizes
    x = pcm.astype(np.int64)
    peak = np.maximum.reduceat(np.abs(x), begin)
    level = np.sqrt(np.add.reduceat(x * x, begin) / sizes).astype(np.int64)
    turn = np.zeros(len(x), np.int64)
    turn[1:] = (x[1:] >= 0) != (x[:-1] >= 0)
    turn[begin] = 0
    crossings = np.add.reduceat(turn, begin)
    return [f"samples={n};peak={p};rms={r};crossings={c}" for n, p, r, c in zip(sizes.tolist(), peak.tolist(), level.tolist(), crossings.tolist())]


def slices(sizes: list[int], most: int):
    """Cuts a batch into runs of rows of about so many bytes, one row at least."""
    at = 0
    while at < len(sizes):
        upto, total = at, 0
        while upto < len(sizes) and (upto == at or total + sizes[upto] <= most):
            total += sizes[upto]
            upto += 1
        yield at, upto
        at = upto


def store(batches):
    """(doc_id, text) -> (doc_id, n_bytes, media): the payload as a telephony WAV."""
    for batch in batches:
        media, sizes = [], []
        for text in batch.column("text").to_pylist():
            data, n = payload(text)
            codec = pick_codec(data)
            media.append(to_wav(codec, wrap(codec, data)))
            sizes.append(n)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])


def expand_many(wavs: list[bytes], to_rate: int) -> list[bytes]:
    """Telephony WAVs -> resampled 16-bit PCM WAVs: all sounds of one codec and rate go through numpy together."""
    out: list[bytes] = [b""] * len(wavs)
    groups: dict[tuple[str, int], list[tuple[int, bytes]]] = {}
    for i, wav in enumerate(wavs):
        codec, rate, coded = from_wav(wav)
        if codec not in TAGS:
            raise ValueError(f"not a telephony codec: {codec}")
        groups.setdefault((codec, rate), []).append((i, coded))
    for (codec, rate), rows in groups.items():
        sizes = [len(c) // CODED * PER_BLOCK if codec == "ima_adpcm" else len(c) for _, c in rows]
        if not all(sizes):
            raise ValueError("a sound without samples")
        pcm, new = resample(decode(codec, b"".join(c for _, c in rows)), sizes, rate, to_rate)
        at = 0
        for (i, _), n in zip(rows, new.tolist()):
            out[i] = pcm_wav(pcm[at : at + n], to_rate)
            at += n
    return out


def expand(to_rate: int):
    """(media) -> pcm: each telephony WAV as a resampled 16-bit PCM WAV; other columns pass through; null for null."""

    def run(batches):
        for batch in batches:
            media = batch.column("media")
            for at, upto in slices(pc.fill_null(pc.binary_length(media), 0).to_pylist(), SLICE):
                part = media.slice(at, upto - at).to_pylist()
                here = [i for i, w in enumerate(part) if w is not None]
                pcm: list = [None] * len(part)
                for i, wav in zip(here, expand_many([part[i] for i in here], to_rate)):
                    pcm[i] = wav
                rows = batch.slice(at, upto - at)
                yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(pcm, pa.binary())], names=[*batch.schema.names, "pcm"])

    return run


def digest(batches):
    """(doc_id, n_bytes, media, pcm) -> the digest columns, all from the stored bytes read back."""
    for batch in batches:
        rows, sounds = [], []
        for wav, sound in zip(batch.column("media").to_pylist(), batch.column("pcm").to_pylist()):
            codec, _, coded = from_wav(wav)
            data = unwrap(codec, coded)
            _, rate, samples = from_wav(sound)
            sounds.append(samples)
            rows.append((len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-16:]), len(wav), hashlib.sha256(wav).hexdigest(), f"codec={codec};rate={rate};", len(sound), hashlib.sha256(sound).hexdigest()))
        cols = [list(c) for c in zip(*rows)] if rows else [[] for _ in range(8)]
        if rows:
            said = describe(np.frombuffer(b"".join(sounds), "<i2"), [len(s) // 2 for s in sounds])
            cols[5] = [a + b for a, b in zip(cols[5], said)]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
        names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "pcm_bytes", "pcm_sha256"]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["doc_id", "n_bytes", *names])
