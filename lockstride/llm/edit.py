"""Edit distance of many pairs at once: common heads and tails cut on arrays, then a banded bit-vector program over arrays of pairs."""

from __future__ import annotations

import numpy as np

from .support import chunks, codepoints

PAIRS = 8192
# cells of arrays that are gone over several times: small enough for the cache
NEAR_CELLS, CELLS = 30_000, 4_000_000
GROUP_CELLS = 800_000
# bounds from, to, words of a band row and their bits, pairs that make it worthwhile; all others run one by one
BANDS = ((0, 15, 1, 32, 1), (16, 31, 1, 64, 1), (32, 63, 2, 64, 1), (64, 127, 4, 64, 1), (128, 255, 8, 64, 48), (256, 511, 16, 64, 64))


def _compact(flat: np.ndarray) -> np.ndarray:
    """The symbols by rank, in the smallest type that leaves room for two more."""
    if not len(flat):
        return flat.astype(np.uint8)
    seen = np.zeros(int(flat.max()) + 1, dtype=bool)
    seen[flat] = True
    n = int(seen.sum())
    kind = np.uint8 if n < 254 else np.uint16 if n < 65_534 else np.uint32
    return (np.cumsum(seen) - 1).astype(kind)[flat]


def _first_difference(flat, a, b, n, step: int) -> tuple[np.ndarray, np.ndarray]:
    """Per pair: places that agree from a and b on (backwards with step -1), at most n; places of the n that differ."""
    along = np.arange(int(n.max(initial=0)))
    x = np.take(flat, a[:, None] + step * along, mode="clip")
    y = np.take(flat, b[:, None] + step * along, mode="clip")
    differ = (x != y) & (along < n[:, None])
    return np.where(differ.any(axis=1), differ.argmax(axis=1) if len(along) else 0, n), differ.sum(axis=1)


def within(us: list[str], vs: list[str], most: np.ndarray) -> np.ndarray:
    """True where the Levenshtein distance of us[i] and vs[i] is at most most[i]. Exact."""
    count, most = len(us), np.asarray(most, dtype=np.int64)
    out = np.zeros(count, dtype=bool)
    size = np.fromiter(map(len, [*us, *vs]), dtype=np.int64, count=2 * count)
    flat, begin = _compact(codepoints("".join([*us, *vs]))), np.cumsum(size) - size
    # the shorter one of a pair is x
    swap = size[:count] > size[count:]
    a, b = np.where(swap, begin[count:], begin[:count]), np.where(swap, begin[:count], begin[count:])
    n, m = np.where(swap, size[count:], size[:count]), np.where(swap, size[:count], size[count:])
    order = np.argsort(n, kind="stable")
    todo = []
    for lo, hi in chunks(n[order].tolist(), NEAR_CELLS):
        i = order[lo:hi]
        head, unequal = _first_difference(flat, a[i], b[i], n[i], 1)
        tail, _ = _first_difference(flat, a[i] + n[i] - 1, b[i] + m[i] - 1, n[i] - head, -1)
        a[i], b[i] = a[i] + head, b[i] + head
        n[i], m[i] = n[i] - head - tail, m[i] - head - tail
        # what is left costs at least the difference in length, at most the longer one or, at equal length, the places that differ
        out[i] = (m[i] <= most[i]) | (n[i] == m[i]) & (unequal <= most[i])
        todo.append(i[~out[i] & (m[i] - n[i] <= most[i])])
    left = np.concatenate(todo) if todo else np.zeros(0, dtype=np.int64)
    for low, high, words, bits, worth in BANDS:
        rows = left[(most[left] >= low) & (most[left] <= high)]
        if len(rows) < worth:
            continue
        left = left[(most[left] < low) | (most[left] > high)]
        rows = rows[np.argsort(m[rows], kind="stable")]
        for lo, hi in chunks(m[rows].tolist(), CELLS // words):
            for at in range(lo, hi, PAIRS):
                i = rows[at:min(at + PAIRS, hi)]
                out[i] = _bit_band(flat, a[i], n[i], b[i], m[i], most[i], words, bits)
    for i in left.tolist():
        out[i] = _long_band(flat[a[i]:a[i] + n[i]].tolist(), flat[b[i]:b[i] + m[i]].tolist(), int(most[i]))
    return out


def _cells(flat, begin, n, shift, width: int, fill: int) -> np.ndarray:
    """A row per sequence, each moved to the right by its shift; `fill` elsewhere."""
    out = np.full((len(begin), width), fill, dtype=flat.dtype)
    for row, a, k, s in zip(out, begin.tolist(), n.tolist(), shift.tolist()):
        row[s:s + k] = flat[a:a + k]
    return out


def _bit_band(flat, a, n, b, m, most: np.ndarray, words: int, bits: int) -> np.ndarray:
    """A row of the band is `words` words of `bits` bits per pair: the bit-vector recurrence along the diagonal. The first of a pair isn't longer than the second, bounds not longer than the second."""
    p, t, size, kind = len(a), most, bits * words, np.dtype(f"u{bits // 8}").type
    none = int(np.iinfo(flat.dtype).max)
    x = _cells(flat, a, n, np.zeros(p, dtype=np.int64), int(n.max()) + 1, none)
    # bit k of the band in row i stands for y[i + t + 1 - size + k]; the bound t is each pair's own
    left = size - 1 - t
    y = _cells(flat, b, m, left, 2 * size + int(m.max()) + 2, none - 1)
    # all ones from bit `left` on
    from_word = np.clip(left[None, :] - bits * np.arange(words)[:, None], 0, bits)
    vp = np.where(from_word == bits, kind(0), kind((1 << bits) - 1) << np.minimum(from_word, bits - 1).astype(kind))
    vn = np.zeros_like(vp)
    one, high = kind(1), kind(bits - 1)
    top, spot, dist = kind(1 << bits - 1), np.full(p, size - 2), t.copy()
    ok = np.zeros(p, dtype=bool)
    ok[n == 0] = m[n == 0] <= most[n == 0]
    eq = _matches(x, y, size, words, kind)
    place, along, limit, rows_of, open_ = np.arange(p), m - t, 2 * t + n - m, n, n > 0
    ends, i, first, straight = set(n.tolist()), 0, 0, int((m - t).min())
    while open_.any():
        e = eq[i - first]
        s = e & vp
        s += vp
        if words > 1:
            # carries go up one word; a word that was all ones, which is rare, passes its own on
            carry = (s < vp)[:-1].astype(kind)
            s[1:] += carry
            more = (s[1:] < carry)[:-1]
            while more.any():
                carry = np.concatenate([np.zeros((1, more.shape[1]), dtype=kind), more.astype(kind)])
                s[1:] += carry
                more = (s[1:] < carry)[:-1]
        s ^= vp
        s |= e
        s |= vn
        d0 = s
        hp = d0 | vp
        np.invert(hp, out=hp)
        hp |= vn
        hn = d0 & vp
        if i < straight:
            dist += d0[-1] < top
        else:
            diagonal = i < along
            each, bit, word = np.arange(len(place)), (spot % bits).astype(kind), spot // bits
            up = (hp[word, each] >> bit & one).astype(np.int64)
            down = (hn[word, each] >> bit & one).astype(np.int64)
            dist += np.where(diagonal, d0[-1] < top, up - down)
            spot = np.where(diagonal, spot, np.maximum(spot - 1, 0))
        moved = d0 >> one
        if words > 1:
            moved[:-1] |= d0[1:] << high
        np.bitwise_and(moved, hp, out=vn)
        moved |= hp
        np.invert(moved, out=moved)
        moved |= hn
        vp = moved
        i += 1
        if i in ends:
            end = open_ & (rows_of == i)
            ok[place[end]] = dist[end] <= most[place[end]]
            open_ &= ~end
        if i % 8 == 0:
            open_ &= dist <= limit
            if 3 * np.count_nonzero(open_) < 2 * len(open_):
                place, spot, dist, along, limit, rows_of = (z[open_] for z in (place, spot, dist, along, limit, rows_of))
                vp, vn, eq, first = vp[:, open_], vn[:, open_], eq[i - first:, :, open_], i
                open_ = open_[open_]
    return ok


def _matches(x: np.ndarray, y: np.ndarray, size: int, words: int, kind) -> np.ndarray:
    """[row, word, pair]: bits of the places of the band of each row whose symbol is the row's."""
    p, rows = x.shape
    out = np.empty((rows, words, p), dtype=kind)
    each = max(1, GROUP_CELLS // (rows * size))
    for g in range(0, p, each):
        window = np.lib.stride_tricks.sliding_window_view(y[g:g + each], size, axis=1)[:, :rows]
        bits = np.packbits(window == x[g:g + each, :, None], axis=2, bitorder="little")
        out[:, :, g:g + each] = bits.view(kind).transpose(1, 2, 0)
    return out


def _long_band(x: list[int], y: list[int], t: int) -> bool:
    """The same recurrence for one pair with a wide band, on Python's long integers."""
    n, m, size = len(x), len(y), 2 * t + 2
    if not n:
        return m <= t
    full, where = (1 << size) - 1, {}
    for k, c in enumerate(y):
        where.setdefault(c, []).append(k)
    bits = {}
    for c in set(x) & set(where):
        b = bytearray(m // 8 + 1)
        for k in where[c]:
            b[k >> 3] |= 1 << (k & 7)
        bits[c] = int.from_bytes(b, "little")
    vp, vn, dist, top, spot = full << size - t - 1 & full, 0, t, 1 << size - 1, 1 << size - 2
    for i, c in enumerate(x):
        begin, eq = i + t + 1 - size, bits.get(c, 0)
        eq = (eq >> begin if begin >= 0 else eq << -begin) & full
        d0 = ((eq & vp) + vp & full ^ vp) | eq | vn
        hp = vn | full & ~(d0 | vp)
        hn = d0 & vp
        if i < m - t:
            dist += not d0 & top
        else:
            dist += bool(hp & spot) - bool(hn & spot)
            spot >>= 1
        if dist > 2 * t + n - m:
            return False
        d0 >>= 1
        vp = hn | full & ~(d0 | hp)
        vn = d0 & hp
    return dist <= t
