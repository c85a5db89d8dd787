"""The keyed noise of `noise.Noise` over arrays: the same draws, for all pairs of two lists of ids at once."""

from __future__ import annotations

from hashlib import md5
from math import floor, sin

import numpy as np

from edgeveil.functions.noise import DIGITS

_T = [np.uint32(floor(abs(sin(i + 1)) * 2**32)) for i in range(64)]
_S = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)]
_P = [np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5)]
#: Draws worked on at once, so that they stay in the cache.
CHUNK = 1 << 16


def _digits(ids: np.ndarray) -> list[tuple[slice, int]]:
    """Runs of rising ids with equally many digits."""
    n = np.char.str_len(ids.astype(str)) if len(ids) else np.zeros(0, int)
    cuts = [0, *(np.flatnonzero(np.diff(n)) + 1).tolist(), len(ids)]
    return [(slice(a, b), int(n[a])) for a, b in zip(cuts, cuts[1:]) if b > a]


def _put(words: dict[int, np.ndarray | int], at: int, byte) -> None:
    words[at // 4] = words.get(at // 4, 0) + byte * (1 << 8 * (at % 4))


def _write(ids: np.ndarray, digits: int, at: int) -> dict[int, np.ndarray]:
    """Words of a message, by place, with the decimal digits of ids from byte `at`."""
    out: dict[int, np.ndarray] = {}
    for i in range(digits):
        _put(out, at + i, ids // 10 ** (digits - 1 - i) % 10 + 48)
    return {k: x.astype(np.uint32) for k, x in out.items()}


def _rounds(m: list, shape: tuple[int, int]) -> tuple[np.ndarray, np.ndarray]:
    """The first two words of the MD5 digest of one block; m: its 16 words, as numbers or arrays that broadcast to shape.

    Rounds before the first word that makes the shape whole are done on one row or column.
    """
    start = [np.uint32(x) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]
    a, b, c, d = (np.full((1, 1), x, np.uint32) for x in start)
    f = g = None
    for i in range(64):
        turn, k = i // 16, (i, 5 * i + 1, 3 * i + 5, 7 * i)[i // 16] % 16
        s, word = _S[turn][i % 4], m[k]
        if f is None and isinstance(word, np.ndarray) and np.broadcast_shapes(b.shape, word.shape) == shape:
            a, b, c, d = (np.array(np.broadcast_to(x, shape), order="C") for x in (a, b, c, d))
            f, g = np.empty(shape, np.uint32), np.empty(shape, np.uint32)
        if f is None:  # within the first turn: it reads every word
            h = (d ^ (b & (c ^ d))) + a + (word + _T[i] if isinstance(word, np.ndarray) else np.uint32((word + int(_T[i])) & 0xFFFFFFFF))
            a, d, c, b = d, c, b, b + ((h << np.uint32(s)) | (h >> np.uint32(32 - s)))
            continue
        if turn == 0:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif turn == 1:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif turn == 2:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.invert(d, out=f)
            f |= b
            f ^= c
        f += a
        if not isinstance(word, np.ndarray):
            f += np.uint32((word + int(_T[i])) & 0xFFFFFFFF)
        elif word.size < f.size:
            f += word + _T[i]
        else:
            f += word
            f += _T[i]
        np.left_shift(f, np.uint32(s), out=g)
        f >>= np.uint32(32 - s)
        f |= g
        f += b
        a, d, c, b, f = d, c, b, f, a
    return a + start[0], b + start[1]


def _md5(seed: int, stream: str, x: np.ndarray, y: np.ndarray, across: bool) -> np.ndarray:
    out, head = np.empty((len(y), len(x)) if across else (len(x), len(y))), f"{seed}|{stream}|".encode()
    by_x, by_y = ((lambda w: w[None, :]), (lambda w: w[:, None])) if across else ((lambda w: w[:, None]), (lambda w: w[None, :]))
    for xs, nx in _digits(x):
        for ys, ny in _digits(y):
            size = len(head) + nx + 1 + ny
            if size > 55:
                block = np.array([[int(md5(head + f"{a}|{b}".encode()).hexdigest()[:13], 16) for b in y[ys].tolist()] for a in x[xs].tolist()], float)
                out[(ys, xs) if across else (xs, ys)] = block.T if across else block
                continue
            fixed: dict[int, int] = {14: size * 8}
            for i, byte in enumerate(head):
                _put(fixed, i, byte)
            _put(fixed, len(head) + nx, ord("|"))
            _put(fixed, size, 0x80)
            # rows are written a few at a time
            rows, columns = (ys, xs) if across else (xs, ys)
            left, right = {k: by_x(w) for k, w in _write(x[xs], nx, len(head)).items()}, {k: by_y(w) for k, w in _write(y[ys], ny, len(head) + nx + 1).items()}
            step = max(1, CHUNK // (columns.stop - columns.start))
            for a in range(0, rows.stop - rows.start, step):
                n = min(rows.stop - rows.start, a + step) - a

                def word(k):
                    found = [w[a : a + n] if in_rows else w for w, in_rows in ((left.get(k), not across), (right.get(k), across)) if w is not None]  # noqa: B023
                    return sum(found[1:], found[0] + np.uint32(fixed.get(k, 0))) if found else fixed.get(k, 0)  # noqa: B023

                p, q = _rounds([word(k) for k in range(16)], (n, columns.stop - columns.start))
                draw = p.byteswap().astype(float)
                draw *= 1 << 20
                q = q.byteswap()
                q >>= np.uint32(12)
                draw += q
                out[rows.start + a : rows.start + a + n, columns] = draw
    return out


def _turn(x, n: int):
    return (x << np.uint64(n)) | (x >> np.uint64(64 - n))


def _mix(h):
    h = (h ^ (h >> np.uint64(33))) * _P[1]
    h = (h ^ (h >> np.uint64(29))) * _P[2]
    return h ^ (h >> np.uint64(32))


def _long(x: np.ndarray, h: np.ndarray) -> np.ndarray:
    h = (h + _P[4] + np.uint64(8)) ^ (_turn(x.astype(np.uint64) * _P[1], 31) * _P[0])
    return _mix(_turn(h, 27) * _P[0] + _P[3])


def _text(text: bytes, h: np.ndarray) -> np.ndarray:
    """Of under 32 bytes."""
    h, at = h + _P[4] + np.uint64(len(text)), 0
    while at + 8 <= len(text):
        h = _turn(h ^ (_turn(np.array([int.from_bytes(text[at : at + 8], "little")], np.uint64) * _P[1], 31) * _P[0]), 27) * _P[0] + _P[3]
        at += 8
    if at + 4 <= len(text):
        h = _turn(h ^ (np.array([int.from_bytes(text[at : at + 4], "little")], np.uint64) * _P[0]), 23) * _P[1] + _P[2]
        at += 4
    for byte in text[at:]:
        h = _turn(h ^ (np.array([byte], np.uint64) * _P[4]), 11) * _P[0]
    return _mix(h)


def uniform(kind: str, seed: int, stream: str, x: np.ndarray, y: np.ndarray | None = None, across: bool = False) -> np.ndarray:
    """Noise(kind=kind).uniform(stream, x[, y]) for every x, and every y with it; `rand` is drawn from a generator that the first ids start. across: a row for each y."""
    if kind == "rand":
        made = np.random.default_rng([seed, len(stream), int(x[0]), int(y[0]) if y is not None else 0])
        return made.random(len(x) if y is None else (len(y), len(x)) if across else (len(x), len(y)))
    if kind == "xxhash64":
        h = _long(x, _text(stream.encode(), _long(np.array([seed], np.int64), np.array([42], np.uint64))))
        if y is None:
            draw = (h >> np.uint64(12)).astype(float)
        else:
            rows, columns = (y[:, None], h[None, :]) if across else (h[:, None], y[None, :])
            draw, step = np.empty((rows.shape[0], columns.shape[1])), max(1, CHUNK // max(1, columns.shape[1]))
            for a in range(0, len(draw), step):
                part = rows[a : a + step]
                draw[a : a + step] = (_long(part, columns) if across else _long(columns, part)) >> np.uint64(12)
    elif y is None:
        draw = np.array([int(md5(f"{seed}|{stream}|{k}".encode()).hexdigest()[:13], 16) for k in x.tolist()], float)
    else:
        draw = _md5(seed, stream, x, y, across)
    draw += 0.5
    draw /= float(1 << 52)
    return draw


def laplace(kind: str, scale: float, seed: int, stream: str, x: np.ndarray, y: np.ndarray | None = None, across: bool = False) -> np.ndarray:
    u = uniform(kind, seed, stream, x, y, across)
    u -= 0.5
    size = np.abs(u)
    size *= -2
    size += 1
    np.log(size, out=size)
    size *= -scale
    return np.copysign(size, u, out=size)


def flip_words(rate: float, seed: int, stream: str, u: np.ndarray, blk: np.ndarray) -> np.ndarray:
    """Noise(kind="xxhash64").flip_word for every u, and every blk with it."""
    start = _long(u, _text(stream.encode(), _long(np.array([seed], np.int64), np.array([42], np.uint64))))
    out, digits = np.zeros((len(u), len(blk)), np.uint64), round(rate * (1 << DIGITS))
    if not digits:
        return out.view(np.int64)
    step = max(1, CHUNK // 4 // max(1, len(blk)))
    for a in range(0, len(u), step):
        head = _long(blk[None, :], start[a : a + step, None])
        head += _P[4] + np.uint64(4)
        word, h, g = out[a : a + step], np.empty_like(head), np.empty_like(head)
        # below the lowest digit that is set a word stays empty
        for i in range((digits & -digits).bit_length() - 1, DIGITS):
            np.bitwise_xor(head, np.uint64(i * int(_P[0]) % (1 << 64)), out=h)
            np.left_shift(h, np.uint64(23), out=g)
            h >>= np.uint64(41)
            h |= g
            h *= _P[1]
            h += _P[2]
            for turn, factor in ((33, _P[1]), (29, _P[2]), (32, None)):
                np.right_shift(h, np.uint64(turn), out=g)
                h ^= g
                if factor is not None:
                    h *= factor
            if digits >> i & 1:
                word |= h
            else:
                word &= h
    return out.view(np.int64)
