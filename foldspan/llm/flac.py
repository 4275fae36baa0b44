"""FLAC streams of 8-bit mono samples, coded and decoded for whole batches of streams by numpy.

Every stream has STREAMINFO (with the MD5 of its samples), a SEEKTABLE with a point for every frame, and frames of
BLOCK samples, the last one shorter.  A frame is constant, verbatim, a fixed predictor of order 0-4 or a quantised
linear predictor, with Rice-coded residuals.  The decoder walks the Rice codes of all frames in lock step, undoes the
predictors, and checks the CRC-8 of each header, the CRC-16 of each frame and the MD5 of each stream; any difference is an
error, never a changed sample.  It takes streams without a seek table (frames are then found by their headers) and
residuals in several partitions.
"""

from __future__ import annotations

import hashlib

import numpy as np

BLOCK, RATE, CHUNK = 4608, 8000, 1 << 20
MOST_K, PRECISION, GAIN = 14, 10, 0.92


class FlacError(ValueError):
    pass


# ------------------------------------------------------------------------------------------------------------ CRC


def _crc_table(bits: int, poly: int) -> np.ndarray:
    top, mask = 1 << (bits - 1), (1 << bits) - 1
    out = []
    for byte in range(256):
        c = byte << (bits - 8)
        for _ in range(8):
            c = (c << 1 ^ poly if c & top else c << 1) & mask
        out.append(c)
    return np.array(out, np.uint16)


CRC8, CRC16 = _crc_table(8, 0x07), _crc_table(16, 0x8005)
_AHEAD: dict[int, np.ndarray] = {}


def _ahead(bits: int, n: int) -> np.ndarray:
    """Row d: the effect of a byte that d more bytes follow.  CRCs are linear, so a CRC is the XOR of such effects."""
    t = CRC8 if bits == 8 else CRC16
    have = _AHEAD.get(bits)
    if have is None or len(have) < n:
        rows = np.empty((max(n, 6000), 256), np.uint16)
        rows[0] = t
        for d in range(1, len(rows)):
            c = rows[d - 1]
            rows[d] = t[c] if bits == 8 else (c << 8) ^ t[c >> 8]
        _AHEAD[bits] = have = rows
    return have


def crcs(bits: int, data: np.ndarray, start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """The CRC of each range of ``data``; no range may be empty."""
    if not len(start):
        return np.zeros(0, np.uint16)
    effect = _ahead(bits, int(length.max()))
    first = np.cumsum(length) - length
    after = np.repeat(first + length, length) - np.arange(length.sum()) - 1
    at = np.repeat(start - first, length) + np.arange(length.sum())
    return np.bitwise_xor.reduceat(effect[after, data[at]], first)


# ---------------------------------------------------------------------------------------------------------- coding


def _utf8_number(n: int) -> bytes:
    """The frame number in the extended UTF-8 form."""
    if n < 0x80:
        return bytes([n])
    size = next(k for k in range(2, 8) if n < 1 << (5 * k + 1))
    tail = [0x80 | n >> (6 * i) & 0x3F for i in range(size - 1)]
    return bytes([(0xFF << (8 - size)) & 0xFF | n >> (6 * (size - 1)), *tail[::-1]])


def _frame_header(number: int, n: int, block: int) -> bytes:
    """Without its CRC-8."""
    code = {192: 1, 576: 2, 1152: 3, 2304: 4, 4608: 5}.get(n if n == block else 0, 7)
    return bytes([0xFF, 0xF8, code << 4 | 4, 0x02]) + _utf8_number(number) + ((n - 1).to_bytes(2, "big") if code == 7 else b"")


def _linear_predictors(x, start, length, at, frame, order):
    """Levinson-Durbin for all frames together -> quantised coefficients (frames x order) and shifts."""
    f = x.astype(np.float64)
    auto = []
    for lag in range(order + 1):
        prod = f.copy()
        prod[lag:] *= f[: len(f) - lag]
        prod[at < lag] = 0
        auto.append(np.add.reduceat(prod, start))
    auto = np.array(auto)
    err, a = auto[0] + 1e-9, np.zeros((order, len(start)))
    for i in range(order):
        k = (auto[i + 1] - (a[:i] * auto[1 : i + 1][::-1]).sum(axis=0)) / err
        a[:i], a[i] = a[:i] - k * a[:i][::-1], k
        err = np.maximum(err * (1 - k * k), 1e-9)
    most = np.maximum(np.abs(a).max(axis=0), 1e-9)
    shift = np.clip(PRECISION - 1 - np.ceil(np.log2(most)).astype(np.int64), 0, 15)
    limit = (1 << (PRECISION - 1)) - 1
    q = np.clip(np.rint(a * (1 << shift)), -limit, limit).astype(np.int64)
    return q.T, shift


def encode(payloads: list[bytes], block: int = BLOCK, lpc_order: int = 0, gain: float = GAIN) -> list[bytes]:
    """One FLAC stream for each payload; a byte b is the sample b - 128.  Payloads may not be empty.

    Linear predictors of ``lpc_order`` are taken for frames whose residuals they bring below ``gain`` times those of the
    best fixed one; 0 leaves them out.  Work goes on CHUNK samples at a time, however long the payloads are.
    """
    if not all(payloads):
        raise FlacError("an empty payload")
    step = CHUNK // block * block
    parts = [(s, at) for s, p in enumerate(payloads) for at in range(0, len(p), step)]
    coded: list[list[tuple[bytes, np.ndarray]]] = [[] for _ in payloads]
    group: list[tuple[int, int]] = []
    held = 0
    for s, at in [*parts, (-1, 0)]:
        n = min(step, len(payloads[s]) - at) if s >= 0 else 0
        if group and (s < 0 or held + n > CHUNK):
            done = _encode_frames([payloads[g][a : a + step] for g, a in group], [a // block for _, a in group], block, lpc_order, gain)
            for (g, _), frames in zip(group, done, strict=True):
                coded[g].append(frames)
            group, held = [], 0
        group.append((s, at))
        held += n
    return [_stream(p, b"".join(f for f, _ in c), np.concatenate([b for _, b in c]), block) for p, c in zip(payloads, coded, strict=True)]


def _stream(payload: bytes, frames: bytes, bounds: np.ndarray, block: int) -> bytes:
    """Metadata in front of frames of the sizes ``bounds``."""
    size, count = len(payload), len(bounds)
    most = min(block, max(16, size)).to_bytes(2, "big")
    info = b"\x00\x00\x00\x22" + most + most + int(bounds.min()).to_bytes(3, "big") + int(bounds.max()).to_bytes(3, "big")
    info += (RATE << 44 | 7 << 36 | size).to_bytes(8, "big")
    info += hashlib.md5((np.frombuffer(payload, np.uint8) ^ 0x80).tobytes(), usedforsecurity=False).digest()
    seek = np.zeros((count, 18), np.uint8)
    first = np.arange(count) * block
    seek[:, :8] = first.astype(">u8")[:, None].view(np.uint8)
    seek[:, 8:16] = (np.cumsum(bounds) - bounds).astype(">u8")[:, None].view(np.uint8)
    seek[:, 16:] = np.minimum(block, size - first).astype(">u2")[:, None].view(np.uint8)
    # A table of points has a 24-bit size; a longer stream goes without and is read by its frame headers.
    table = b"\x03" + (18 * count).to_bytes(3, "big") + seek.tobytes() if 18 * count < 1 << 24 else b""
    return b"fLaC" + (info + b"\x83" + table[1:] if table else b"\x80" + info[1:]) + frames


def _encode_frames(pieces: list[bytes], first_number: list[int], block: int, lpc_order: int, gain: float) -> list[tuple[bytes, np.ndarray]]:
    """The frames of each piece, and their sizes."""
    raw = np.frombuffer(b"".join(pieces), np.uint8)
    x = raw.astype(np.int32) - 128
    sizes = np.array([len(p) for p in pieces], np.int64)
    per = -(-sizes // block)
    stream = np.repeat(np.arange(len(sizes)), per)
    first = np.cumsum(per) - per
    inside = np.arange(len(stream)) - first[stream]
    number = inside + np.array(first_number, np.int64)[stream]
    begin = (np.cumsum(sizes) - sizes)[stream] + inside * block
    length = np.minimum(block, sizes[stream] - inside * block)
    frames, n = len(stream), len(x)
    frame = np.repeat(np.arange(frames), length)
    at = np.arange(n) - begin[frame]

    # The predictor of each frame: the fixed order with the least residuals, or the linear one if it has fewer yet.
    best, cost, order, r = x.copy(), None, np.zeros(frames, np.int64), x
    for o in range(5):
        if o:
            r = np.diff(r, prepend=r[:1])
        total = np.add.reduceat(np.where(at >= o, np.abs(r), 0), begin, dtype=np.int64) + 8 * o
        total = np.where(length > o, total, np.iinfo(np.int64).max)
        if cost is None:
            cost = total
        else:
            better = total < cost
            cost, order = np.where(better, total, cost), np.where(better, o, order)
            best = np.where(better[frame], r, best)
    linear = np.zeros(frames, bool)
    if lpc_order:
        q, shift = _linear_predictors(x, begin, length, at, frame, lpc_order)
        guess = np.zeros(n, np.int64)
        for j in range(lpc_order):
            guess[j + 1 :] += q[frame[j + 1 :], j] * x[: n - j - 1]
        r = (x - (guess >> shift[frame])).astype(np.int32)
        total = np.add.reduceat(np.where(at >= lpc_order, np.abs(r), 0), begin, dtype=np.int64) + 2 * lpc_order * PRECISION
        linear = (total < gain * cost) & (length > lpc_order)
        order = np.where(linear, lpc_order, order)
        best = np.where(linear[frame], r, best)
    coded = at >= order[frame]
    u = np.where(coded, best << 1 ^ best >> 31, 0).astype(np.int64)
    codes = length - order
    bits, k = np.add.reduceat(u, begin) + codes, np.zeros(frames, np.int64)
    for j in range(1, MOST_K):
        b = np.add.reduceat(u >> j, begin) + codes * (1 + j)
        k, bits = np.where(b < bits, j, k), np.minimum(b, bits)
    extra = np.where(linear, 9 + order * PRECISION, 0)
    body = 8 + 8 * order + extra + 10 + bits
    constant = np.maximum.reduceat(x, begin) == np.minimum.reduceat(x, begin)
    verbatim = ~constant & (body >= 8 + 8 * length)
    plain = ~constant & ~verbatim
    body = np.where(constant, 16, np.where(verbatim, 8 + 8 * length, body))

    heads = [_frame_header(int(i), int(m), block) for i, m in zip(number, length, strict=True)]
    head = np.array([len(h) + 1 for h in heads], np.int64)
    frame_bytes = head + -(-body // 8) + 2
    off = np.cumsum(frame_bytes) - frame_bytes

    bit = np.zeros(int(frame_bytes.sum()) * 8, np.uint8)
    after = (off + head + 1) * 8 + 8 * order  # behind the warm-up samples
    if linear.any():
        f = np.flatnonzero(linear)
        fields = [(np.full(len(f), PRECISION - 1), 4), (shift[f], 5)] + [(q[f, j], PRECISION) for j in range(lpc_order)]
        p = after[f].copy()
        for value, width in fields:
            for j in range(width):
                bit[p + j] = value >> (width - 1 - j) & 1
            p += width
    after = after + extra
    f = np.flatnonzero(plain)
    for j in range(4):
        bit[after[f] + 6 + j] = k[f] >> (3 - j) & 1
    use = np.flatnonzero(coded & plain[frame])
    v, fr = u[use], frame[use]
    kk = k[fr]
    width = (v >> kk) + 1 + kk
    place = np.cumsum(width) - width
    opening = np.flatnonzero(np.r_[True, fr[1:] != fr[:-1]]) if len(fr) else np.zeros(0, np.int64)
    base = np.zeros(frames, np.int64)
    base[fr[opening]] = after[fr[opening]] + 10 - place[opening]
    one = place + base[fr] + (v >> kk)
    bit[one] = 1
    for j in range(int(kk.max()) if len(kk) else 0):
        some = kk > j
        bit[one[some] + 1 + j] = v[some] >> (kk[some] - 1 - j) & 1
    out = np.packbits(bit)
    del bit

    kind = np.where(constant, 0, np.where(verbatim, 1, np.where(linear, 32 + order - 1, 8 + order)))
    out[off + head] = kind << 1
    sub = off + head + 1
    out[sub[constant]] = raw[begin[constant]] ^ 0x80
    for j in range(int(order[plain].max()) if plain.any() else 0):
        some = plain & (order > j)
        out[sub[some] + j] = raw[begin[some] + j] ^ 0x80
    whole = np.flatnonzero(verbatim[frame])
    out[sub[frame[whole]] + at[whole]] = raw[whole] ^ 0x80
    for h, o in zip(heads, off.tolist(), strict=True):
        out[o : o + len(h)] = np.frombuffer(h, np.uint8)
    out[off + head - 1] = crcs(8, out, off, head - 1)
    check = crcs(16, out, off, frame_bytes - 2)
    out[off + frame_bytes - 2], out[off + frame_bytes - 1] = check >> 8, check & 0xFF

    begin_of, end_of = off[first], (off + frame_bytes)[first + per - 1]
    return [(out[o:e].tobytes(), frame_bytes[i : i + m]) for o, e, i, m in zip(begin_of.tolist(), end_of.tolist(), first.tolist(), per.tolist(), strict=True)]


# -------------------------------------------------------------------------------------------------------- decoding


def _metadata(data: bytes) -> tuple[dict, int]:
    if data[:4] != b"fLaC":
        raise FlacError("no stream marker")
    p, last, info = 4, False, {}
    while not last:
        kind, size = data[p], int.from_bytes(data[p + 1 : p + 4], "big")
        body, last = data[p + 4 : p + 4 + size], bool(kind & 0x80)
        if kind & 0x7F == 0:
            packed = int.from_bytes(body[10:18], "big")
            if packed >> 41 & 7 or (packed >> 36 & 31) != 7:
                raise FlacError("only 8-bit mono is read")
            info |= {"block": int.from_bytes(body[2:4], "big"), "total": packed & (1 << 36) - 1, "md5": body[18:34]}
        elif kind & 0x7F == 3:
            if size % 18 or len(body) != size:
                raise FlacError("the seek table is damaged")
            points = np.frombuffer(body, np.uint8).reshape(-1, 18)
            offsets = np.ascontiguousarray(points[:, 8:16]).view(">u8")[:, 0]
            real = np.ascontiguousarray(points[:, :8]).view(">u8")[:, 0] != (1 << 64) - 1
            info["seek"] = offsets[real].astype(np.int64)
        p += 4 + size
    if "total" not in info:
        raise FlacError("no STREAMINFO")
    return info, p


def _read_number(data: bytes, p: int) -> tuple[int, int]:
    lead = data[p]
    if lead < 0x80:
        return lead, p + 1
    size = 8 - (lead ^ 0xFF).bit_length()
    value = lead & (0x7F >> size)
    for b in data[p + 1 : p + size]:
        value = value << 6 | b & 0x3F
    return value, p + size


BLOCK_CODES = {1: 192} | {c: 576 << (c - 2) for c in range(2, 6)} | {c: 256 << (c - 8) for c in range(8, 16)}


def _header(data: bytes, p: int) -> tuple[int, int, int]:
    """(frame number, samples, end) of the frame header at p."""
    if data[p] != 0xFF or data[p + 1] & 0xFE != 0xF8 or data[p + 3] >> 4:
        raise FlacError("no frame header")
    code, rate = data[p + 2] >> 4, data[p + 2] & 15
    number, q = _read_number(data, p + 4)
    if code in (6, 7):
        n, q = int.from_bytes(data[q : q + code - 5], "big") + 1, q + code - 5
    else:
        n = BLOCK_CODES.get(code, 0)
    q += {12: 1, 13: 2, 14: 2}.get(rate, 0)
    c = 0
    for b in data[p:q]:
        c = int(CRC8[c ^ b])
    if not n or c != data[q]:
        raise FlacError("a frame header is damaged")
    return number, n, q + 1


def _find_frames(data: bytes, p: int) -> list[int]:
    """Frame starts of a stream without a seek table: headers with the next number whose predecessor's CRC-16 is right."""
    starts, want = [], 0
    q = data.find(b"\xff\xf8", p)
    while q >= 0:
        try:
            ok = _header(data, q)[0] == want
        except (FlacError, IndexError):
            ok = False
        if ok and (not starts or not crcs(16, np.frombuffer(data, np.uint8), np.array([starts[-1]]), np.array([q - starts[-1]]))[0]):
            starts.append(q)
            want += 1
        q = data.find(b"\xff\xf8", q + 1)
    return starts


def _integrate(y: np.ndarray, warm: np.ndarray, order: int, start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Undo a fixed predictor: sums of residuals, once for each order.  ``y`` holds the frames one behind the other, zero at
    their warm-up samples; ``warm`` (frames x order) has those."""
    deltas = [warm]
    for _ in range(order - 1):
        deltas.append(np.diff(deltas[-1], axis=1))
    for m in range(order, 0, -1):
        y[start + m - 1] = deltas[m - 1][:, 0]
        y = np.cumsum(y)
        y -= np.repeat(np.r_[0, y[start[1:] - 1]], length)
        for j in range(m - 1):
            y[start + j] = 0
    for j in range(order):
        y[start + j] = warm[:, j]
    return y


def _predict(out, rest, raw, data, start, n, order, coefficients, shift) -> None:
    """Undo linear predictors of frames, longest first, into ``out``: all frames take a sample a step, each in its column."""
    column, deep = np.repeat(np.arange(len(n)), n), int(order.max())
    row = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
    at = start[column] + row
    error, x = np.zeros((int(n[0]), len(n)), np.int64), np.zeros((int(n[0]), len(n)), np.int64)
    error[row, column] = rest[at]
    for j in range(deep):
        some = np.flatnonzero(order > j)
        x[j, some] = (raw[data[some] + j] ^ 0x80).astype(np.int64) - 128
    newest_last = np.ascontiguousarray(coefficients[:, :deep][:, ::-1].T)
    active = np.searchsorted(-n, -np.arange(1, int(n[0]) + 1), side="right").tolist()
    for t in range(int(order.min()), deep):  # frames whose predictor is shorter than the longest begin earlier
        some = np.flatnonzero((order <= t) & (n > t))
        guess = (newest_last[deep - t :, some] * x[:t, some]).sum(axis=0) if t else np.zeros(len(some), np.int64)
        x[t, some] = error[t, some] + (guess >> shift[some])
    for t in range(deep, len(active)):
        m = active[t]
        guess = np.einsum("jm,jm->m", newest_last[:, :m], x[t - deep : t, :m])
        x[t, :m] = error[t, :m] + (guess >> shift[:m])
    out[at] = x[row, column]


def decode(streams: list[bytes]) -> list[bytes]:
    """The payloads, each checked against all its sums."""
    return [b"".join(p for _, p in blocks) for blocks in decode_blocks(streams)]


def decode_blocks(streams: list[bytes]) -> list[list[tuple[int, bytes]]]:
    """For each stream its PCM blocks: (first sample, samples as unsigned bytes), in order.  Damage of any kind is a
    FlacError."""
    if not streams:
        return []
    try:
        return _decode_blocks(streams)
    except (IndexError, ValueError, OverflowError, MemoryError) as e:  # damaged sizes lead beyond the stream
        raise e if isinstance(e, FlacError) else FlacError("the stream is damaged") from e


def _decode_blocks(streams: list[bytes]) -> list[list[tuple[int, bytes]]]:
    heads, at, samples, ends, owner, where = [], [], [], [], [], 0
    infos = []
    for s, data in enumerate(streams):
        info, p = _metadata(data)
        infos.append(info)
        starts = (p + info["seek"]).tolist() if "seek" in info else _find_frames(data, p)
        total = 0
        for i, q in enumerate(starts):
            number, n, end = _header(data, q)
            if number != i:
                raise FlacError("frames are out of order")
            if not p <= q < len(data):
                raise FlacError("the seek table is damaged")
            at.append(where + q)
            heads.append(where + end)
            samples.append(n)
            owner.append(s)
            total += n
            ends.append(where + (starts[i + 1] if i + 1 < len(starts) else len(data)))
        if total != info["total"]:
            raise FlacError("frames are missing")
        where += len(data)
    raw = np.frombuffer(b"".join(streams), np.uint8)
    at, heads, n, ends = (np.array(v, np.int64) for v in (at, heads, samples, ends))
    pcm, first = [], 0
    while first < len(n):
        last = max(first + 1, int(np.searchsorted(np.cumsum(n[first:]), CHUNK, side="right")) + first)
        low, part = at[first], slice(first, last)
        pcm.append(_decode_frames(raw[low : ends[last - 1]], at[part] - low, heads[part] - low, n[part], ends[part] - low))
        first = last
    pcm = np.concatenate(pcm) if pcm else np.zeros(0, np.uint8)
    start = np.cumsum(n) - n
    result: list[list[tuple[int, bytes]]] = [[] for _ in streams]
    for f, s in enumerate(owner):
        had = result[s][-1][0] + len(result[s][-1][1]) if result[s] else 0
        result[s].append((had, pcm[start[f] : start[f] + n[f]].tobytes()))
    for info, blocks in zip(infos, result, strict=True):
        whole = np.frombuffer(b"".join(b for _, b in blocks), np.uint8) ^ 0x80
        if any(info["md5"]) and hashlib.md5(whole.tobytes(), usedforsecurity=False).digest() != info["md5"]:
            raise FlacError("the MD5 of the samples differs")
    return result


def _decode_frames(raw: np.ndarray, at: np.ndarray, heads: np.ndarray, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Samples of some frames, one behind the other, as unsigned bytes."""
    if crcs(16, raw, at, ends - at).any():
        raise FlacError("a frame is damaged")
    start = np.cumsum(n) - n
    out = np.zeros(int(n.sum()), np.int64)
    kind = raw[heads] >> 1
    if (raw[heads] & 0x81).any():
        raise FlacError("wasted bits are not read")
    data = heads + 1
    signed = lambda v: (v ^ 0x80).astype(np.int64) - 128

    for f in np.flatnonzero(kind == 0):
        out[start[f] : start[f] + n[f]] = signed(raw[data[f]])
    for f in np.flatnonzero(kind == 1):
        out[start[f] : start[f] + n[f]] = signed(raw[data[f] : data[f] + n[f]])
    coded = np.flatnonzero(kind >= 8)
    fixed = kind < 32
    if ((kind[coded] > 12) & fixed[coded]).any():
        raise FlacError("a reserved kind of subframe")
    if len(coded):
        bit = np.unpackbits(raw)
        index = np.arange(len(bit), dtype=np.int32)
        index[bit == 0] = len(bit)
        following = np.minimum.accumulate(index[::-1])[::-1]  # the next 1 at or behind each bit
        del index

        def field(p, width):
            v = np.zeros(len(p), np.int64)
            for j in range(width):
                v = v << 1 | bit[p + j]
            return v

        order = np.where(fixed, kind.astype(np.int64) - 8, kind.astype(np.int64) - 31)
        p = (data + order)[coded] * 8
        lin = np.flatnonzero(~fixed[coded])
        coefficients, shift = np.zeros((len(coded), 32), np.int64), np.zeros(len(coded), np.int64)
        if len(lin):
            precision = field(p[lin], 4) + 1
            shift[lin] = field(p[lin] + 4, 5)
            q = p[lin] + 9
            for g in np.unique(precision):
                same = precision == g
                for j in range(int(order[coded][lin][same].max())):
                    have = same & (order[coded][lin] > j)
                    v = field(q[have] + j * g, int(g))
                    coefficients[lin[have], j] = v - ((v >> (g - 1)) << g)
            p[lin] = q + order[coded][lin] * precision
        method, parts = field(p, 2), field(p + 2, 4)
        if (method > 1).any():
            raise FlacError("a reserved residual coding")
        wide = 4 + method
        p = p + 6
        rest = np.zeros(len(out), np.int64)
        # All frames read a partition together, one code a step; frames with fewer codes drop out.
        for part in range(int((1 << parts).max())):
            live = np.flatnonzero((1 << parts) > part)
            per = n[coded][live] >> parts[live]
            begin = start[coded][live] + part * per + (order[coded][live] if part == 0 else 0)
            count = per - (order[coded][live] if part == 0 else 0)
            k = np.where(wide[live] == 4, field(p[live], 4), field(p[live], 5))
            raw_coded = k == np.where(wide[live] == 4, 15, 31)
            p[live] += wide[live]
            for i in np.flatnonzero(raw_coded):
                width = int(field(p[live[i : i + 1]] , 5)[0])
                q = p[live[i]] + 5 + width * np.arange(count[i])
                v = field(q, width)
                rest[begin[i] : begin[i] + count[i]] = v - ((v >> (width - 1)) << width) if width else 0
                p[live[i]] += 5 + width * count[i]
            rice = np.flatnonzero(~raw_coded & (count > 0))
            turn = rice[np.argsort(-count[rice], kind="stable")]
            kk, base, left = k[turn], begin[turn], count[turn]
            here = p[live[turn]].copy()
            one, place = np.empty(int(left.sum()), np.int64), np.empty(int(left.sum()), np.int64)
            slot = np.cumsum(left) - left
            step = kk + 1
            active = np.searchsorted(-left, -np.arange(1, int(left.max(initial=0)) + 1), side="right")
            for j, m in enumerate(active.tolist()):
                z = following[here[:m]]
                one[slot[:m] + j], place[slot[:m] + j] = z, here[:m]
                here[:m] = z + step[:m]
            p[live[turn]] = here
            ks = np.repeat(kk, left)
            v = one - place
            for j in range(int(kk.max(initial=0))):
                more = ks > j
                v[more] = v[more] << 1 | bit[one[more] + 1 + j]
            rest[np.repeat(base - slot, left) + np.arange(len(v))] = v >> 1 ^ -(v & 1)
        if ((p + 7) // 8 + 2 != ends[coded]).any():
            raise FlacError("a frame does not end where its codes end")
        for o in np.unique(order[coded][fixed[coded]]):
            f = coded[fixed[coded] & (order[coded] == o)]
            index = np.repeat(start[f] - (np.cumsum(n[f]) - n[f]), n[f]) + np.arange(n[f].sum())
            warm = signed(raw[data[f][:, None] + np.arange(o)]) if o else np.zeros((len(f), 0), np.int64)
            out[index] = _integrate(rest[index], warm, int(o), np.cumsum(n[f]) - n[f], n[f]) if o else rest[index]
        if len(lin):
            f = coded[lin]
            turn = np.argsort(-n[f], kind="stable")
            _predict(out, rest, raw, data[f[turn]], start[f[turn]], n[f[turn]], order[f[turn]], coefficients[lin][turn], shift[lin][turn])
    if (np.abs(out + 0.5) > 128).any():
        raise FlacError("a sample is out of range")
    return (out + 128).astype(np.uint8)
