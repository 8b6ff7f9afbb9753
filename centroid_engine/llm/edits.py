"""Edit distances of many pairs of strings at once, within a bound each: the band around the diagonal as bits, column by column.

A published bit-parallel method: the differences of neighbouring cells of a column are kept in machine words, so a
column costs a few operations whatever the band. Here one operation serves the pairs of a whole batch.
"""

from __future__ import annotations

from .common import by_value

by_value(__name__)

#: Bands of more words are worked out pair by pair, with long integers.
WORDS = 8
#: Pairs of one batch, at most; fewer where their strings are long.
PAIRS, CELLS = 1024, 1 << 21
#: Codes that no character has.
LEFT_FILL, RIGHT_FILL = 0, 1


def _coded(texts: list[str]):
    """Codes from 2 of the characters of all texts, one after the other, and where each text begins."""
    import numpy as np

    flat = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    found = np.zeros(int(flat.max(initial=0)) + 1, np.int64)
    found[flat] = 1
    number = np.cumsum(found) + 1
    kind = np.uint8 if number[-1] < 250 else np.uint16 if number[-1] < 65_000 else np.uint32
    return number.astype(kind)[flat], np.cumsum([0, *map(len, texts)])


def _one(a: str, b: str, most: int) -> bool:
    """By long integers; a is the longer."""
    places: dict[str, int] = {}
    for i, c in enumerate(a):
        places.setdefault(c, []).append(i)
    width = 2 * most + 1
    whole = (1 << width) - 1
    masks = {}
    for c in set(b):
        bits = bytearray((len(a) + width) // 8 + 1)
        for i in places.get(c, ()):
            bits[(i + width) >> 3] |= 1 << ((i + width) & 7)
        masks[c] = int.from_bytes(bits, "little")  # shifted up by width, so that windows can begin before the string
    vp, vn, dist = whole ^ ((1 << (width - most - 1)) - 1), 0, most
    top, stop = 1 << (width - 1), most + len(b) - (len(a) - most)
    turn = len(a) - most
    for i, c in enumerate(b):
        x = (masks[c] >> (i + most + 1)) & whole
        d0 = ((((x & vp) + vp) ^ vp) | x | vn) & whole
        hp, hn = vn | (whole ^ (d0 | vp)), d0 & vp
        if i < turn:
            dist += not d0 & top
        else:
            at = 1 << (width - 2 - (i - turn)) if width - 2 >= i - turn else 0
            dist += bool(hp & at) - bool(hn & at)
        if dist > stop:
            return False
        d0 >>= 1
        vp, vn = hn | (whole ^ (d0 | hp)), d0 & hp
    return dist <= most


def within(first: list[str], second: list[str], most: list[int]):
    """For each pair, whether at most ``most`` single characters need to be put in, left out or replaced."""
    import numpy as np

    n = len(first)
    out = np.zeros(n, bool)
    if not n:
        return out
    codes, starts = _coded([*first, *second])
    one, two = starts[:n], starts[n:-1]
    l1, l2 = starts[1 : n + 1] - one, starts[n + 1 :] - two
    swap = l2 > l1
    one, two, l1, l2 = np.where(swap, two, one), np.where(swap, one, two), np.where(swap, l2, l1), np.where(swap, l1, l2)
    bound = np.minimum(np.array(most, np.int64), l1)
    possible = (bound >= 0) & (l1 - l2 <= bound)
    words = (2 * bound + 64) // 64
    for i in np.flatnonzero(possible & (words > WORDS)):
        a, b = (second[i], first[i]) if swap[i] else (first[i], second[i])
        out[i] = _one(a, b, int(bound[i]))
    todo = np.flatnonzero(possible & (words <= WORDS))
    todo = todo[np.lexsort((l1[todo], words[todo]))]
    at = 0
    while at < len(todo):
        w = int(words[todo[at]])
        same = int(np.searchsorted(words[todo], w, "right"))
        end = min(same, at + PAIRS)
        while end > at + 1 and (end - at) * int(l1[todo[end - 1]]) > CELLS:
            end = at + max(1, (end - at) // 2)
        part = todo[at:end]
        out[part] = _batch(codes, one[part], two[part], l1[part], l2[part], bound[part], w)
        at = end
    return out


def _batch(codes, one, two, l1, l2, most, words: int):
    import numpy as np

    width, p = 64 * words, len(one)
    left = width - most - 1
    high = int(l2.max())
    pattern = np.full((p, high + width), RIGHT_FILL, codes.dtype)
    text = np.zeros((p, high), codes.dtype)
    for i in range(p):
        a, s = int(left[i]), int(one[i])
        m = min(int(l1[i]), high + width - a)
        pattern[i, :a] = LEFT_FILL
        pattern[i, a : a + m] = codes[s : s + m]
        text[i, : l2[i]] = codes[two[i] : two[i] + l2[i]]
    text = np.ascontiguousarray(text.T)
    ones, u1, u63 = np.uint64(0xFFFFFFFFFFFFFFFF), np.uint64(1), np.uint64(63)
    place = np.arange(words)[:, None] * 64
    fill = np.clip(left[None, :] - place, 0, 64)
    vp = np.where(fill >= 64, np.uint64(0), ones << np.minimum(fill, 63).astype(np.uint64))
    vn = np.zeros_like(vp)
    dist, turn = most.copy(), l1 - most
    stop = most + l2 - turn
    alive, result = np.arange(p), np.zeros(p, bool)
    first_turn, first_end = int(turn.min()), int(l2.min())
    for i in range(high):
        x = np.packbits((pattern[:, i : i + width] == text[i][:, None]).ravel(), bitorder="little").view(np.uint64).reshape(-1, words).T
        low = x & vp
        total = low + vp
        if words > 1:
            carry = (total < low)[:-1]
            # a carry that runs on through a word of ones is rare
            while carry.any():
                total[1:] += carry
                carry = np.concatenate([np.zeros((1, len(dist)), bool), (carry & (total[1:] == 0))[:-1]])
        d0 = (total ^ vp) | x | vn
        hp, hn = vn | ~(d0 | vp), d0 & vp
        if i < first_turn:
            dist += 1 - (d0[-1] >> u63).astype(np.int64)
        else:
            bit = width - 2 - (i - turn)
            at = np.clip(bit, 0, width - 1)
            word, shift = at // 64, (at % 64).astype(np.uint64)
            cols = np.arange(len(dist))
            step = ((hp[word, cols] >> shift) & u1).astype(np.int64) - ((hn[word, cols] >> shift) & u1).astype(np.int64)
            step = np.where(i < turn, 1 - (d0[-1] >> u63).astype(np.int64), np.where(bit >= 0, step, 0))
            dist += np.where(i < l2, step, 0) if i >= first_end else step
        d0, up = d0 >> u1, d0
        if words > 1:
            d0[:-1] |= up[1:] << u63
        vp, vn = hn | ~(d0 | hp), d0 & hp
        if i % 32 == 31:
            keep = (dist <= stop) & (l2 > i + 1)
            if i % 64 == 63 and i < first_turn:
                keep &= _least(vp, vn, dist, l1, l2, left, i) <= most
            if 4 * keep.sum() < 3 * len(keep):
                done = l2 <= i + 1
                result[alive[done]] = (dist <= most)[done]
                alive, dist, turn, stop, l1, l2, most, left = (v[keep] for v in (alive, dist, turn, stop, l1, l2, most, left))
                if not len(alive):
                    return result
                pattern, text, vp, vn = pattern[keep], text[:, keep], vp[:, keep], vn[:, keep]
                first_turn, first_end = int(turn.min()), int(l2.min())
    result[alive] = dist <= most
    return result


def _least(vp, vn, dist, l1, l2, left, i: int):
    """No fewer edits than these are needed, as column ``i`` (before the band's end passes the pattern's) has it: of each cell its edits, and one for each character by which what is left differs."""
    import numpy as np

    words, p = vp.shape
    up, down = (np.unpackbits(np.ascontiguousarray(v.T).view(np.uint8), axis=1, bitorder="little").view(np.int8) for v in (vp, vn))
    # the words are those of the next column: the last bit is a cell below the band, the one before it has ``dist``
    below = np.cumsum((up - down)[:, -2:0:-1], axis=1, dtype=np.int16)
    cells = np.concatenate([dist[:, None], dist[:, None] - below], axis=1)
    rows = i + 1 + np.arange(64 * words - 2, -1, -1) - left[:, None]
    return (cells + np.abs((l1 - l2)[:, None] + i - rows)).min(axis=1)
