"""Progressive Huffman scans of many pictures at once.

Entropy-coded segments (restart intervals) do not depend on one another, so the segments of a scan that many
pictures share are read in lockstep: each step takes one symbol of every segment that has any left, by a look-up of
the next 16 bits. Writing places words of bits by running sums. Both know all four kinds of scan: first and later
scans of DC and of AC bands, with differing symbols, zero runs, end-of-band runs and corrections.
"""

from __future__ import annotations

import numpy as np

#: fixed values: how many codes there are of each length, enough for all symbols below
DC_LENGTHS = (0, 1, 5, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0, 0, 0)
AC_LENGTHS = (0, 0, 3, 4, 4, 6, 0, 8, 0, 119, 0, 0, 0, 0, 0, 0)
DC_SYMBOLS = (3, 4, 5, 6, 7, 2, 8, 1, 0, 9, 10, 11)
#: short runs of small values and the end of a band first
AC_SYMBOLS = tuple(sorted((s for s in range(256) if 0 < (s & 15) <= 8 or s & 15 == 0), key=lambda s: (4 if s == 0 else 3 * (s >> 4) + (s & 15) + 40 * (s & 15 == 0), s)))


def codes(lengths: tuple[int, ...], symbols: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """Code and length by symbol."""
    code, size = np.zeros(256, np.uint64), np.zeros(256, np.int64)
    at = k = 0
    for n, many in enumerate(lengths, 1):
        for _ in range(many):
            code[symbols[k]], size[symbols[k]] = at, n
            at, k = at + 1, k + 1
        at <<= 1
    return code, size


def lookup(of: dict[tuple[int, int], int]) -> np.ndarray:
    """By the next 16 bits: length of the code times 256, and its symbol; -1 for no code."""
    out = np.full(1 << 16, -1, np.int64)
    for (n, code), symbol in of.items():
        out[code << (16 - n) : (code + 1) << (16 - n)] = n << 8 | symbol
    return out


SIZE_OF = np.array([v.bit_length() for v in range(1 << 12)])


# -- reading


class Segments:
    """The segments of one scan of many pictures, without stuffing, and the blocks that each covers."""

    def __init__(self, parts: list[bytes], targets: np.ndarray, bounds: np.ndarray):
        """targets: numbers of blocks, segment by segment; bounds: where each segment's begin, and the end."""
        self.targets, self.bounds = targets, bounds
        sizes = np.array([len(p) for p in parts], np.int64)
        self.data = np.frombuffer(b"".join([*parts, b"\xff" * 16]), np.uint8)
        self.pos = 8 * (np.cumsum(sizes) - sizes)
        self.last = self.pos + 8 * sizes
        self.words = np.ndarray((len(self.data) - 7,), ">u8", self.data, 0, (1,))

    def ahead(self, at: np.ndarray) -> np.ndarray:
        """The next bits, 57 at least, topmost first."""
        if len(at) and int(at.max()) >> 3 >= len(self.words):
            raise ValueError("a scan ends early")
        return self.words[at >> 3].astype(np.uint64) << (at & 7).astype(np.uint64)

    def bits(self) -> np.ndarray:
        return np.unpackbits(self.data)

    def ended(self, pos: np.ndarray, done: np.ndarray, stop: np.ndarray, last: np.ndarray) -> None:
        if (pos > last).any():
            raise ValueError("a scan ends early")
        if (done > stop).any():
            raise ValueError("a run goes beyond its segment")


def _signed(value: np.ndarray, size: np.ndarray) -> np.ndarray:
    value = value.astype(np.int64)
    return np.where((value >> np.maximum(size - 1, 0)) > 0, value, value - (1 << size) + 1)


def _symbol(seg: Segments, pos: np.ndarray, table: np.ndarray, offset: np.ndarray | int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Symbol, its length, and the bits that follow."""
    w = seg.ahead(pos)
    e = table[(w >> np.uint64(48)).astype(np.int64) + offset]
    if (e < 0).any():
        raise ValueError("no such code")
    return e & 255, e >> 8, w << (e >> 8).astype(np.uint64)


def _top(w: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The first n bits (none give 0)."""
    return (w >> np.uint64(1)) >> (63 - n).astype(np.uint64)


def dc_first(coef: np.ndarray, seg: Segments, of: np.ndarray, tables: np.ndarray, low: int) -> None:
    """of: for each target, which component of the scan it is of; tables: their look-ups, one after the other."""
    diff = np.zeros(len(seg.targets), np.int64)
    pos, cur, stop, last = seg.pos, seg.bounds[:-1].copy(), seg.bounds[1:], seg.last
    while len(cur):
        alive = cur < stop
        if not alive.all():
            seg.ended(pos, cur, stop, last)
            pos, cur, stop, last = pos[alive], cur[alive], stop[alive], last[alive]
            continue
        size, n, rest = _symbol(seg, pos, tables, of[cur] << 16)
        diff[cur] = _signed(_top(rest, size), size) * (size > 0)
        pos, cur = pos + n + size, cur + 1
    first = np.repeat(seg.bounds[:-1], np.diff(seg.bounds))
    for c in np.unique(of):
        mine = np.flatnonzero(of == c)
        total = np.cumsum(diff[mine])
        start = np.searchsorted(mine, first[mine])  # the component's first block of the segment
        coef[seg.targets[mine], 0] = (total - total[start] + diff[mine[start]]) << low


def dc_later(coef: np.ndarray, seg: Segments, low: int) -> None:
    n = np.diff(seg.bounds)
    at = np.repeat(seg.pos - seg.bounds[:-1], n) + np.arange(len(seg.targets))
    if (seg.pos + n > seg.last).any():
        raise ValueError("a scan ends early")
    coef[seg.targets, 0] |= seg.bits()[at].astype(np.int16) << low


def ac_first(coef: np.ndarray, seg: Segments, table: np.ndarray, start: int, end: int, low: int) -> None:
    pos, cur, stop, last = seg.pos, seg.bounds[:-1].copy(), seg.bounds[1:], seg.last
    k = np.full(len(cur), start)
    flat, targets = coef.reshape(-1), seg.targets * 64
    while len(cur):
        alive = cur < stop
        if not alive.all():
            seg.ended(pos, cur, stop, last)
            pos, cur, stop, last, k = pos[alive], cur[alive], stop[alive], last[alive], k[alive]
            continue
        symbol, n, rest = _symbol(seg, pos, table)
        run, size = symbol >> 4, symbol & 15
        some, zeros = size > 0, symbol == 0xF0
        take = np.where(some, size, np.where(zeros, 0, run))
        value = _top(rest, take)
        pos = pos + n + take
        k = k + np.where(some, run, 0)
        if (k[some] > end).any():
            raise ValueError("a coefficient lies beyond its band")
        at = (targets[cur] + k)[some]
        flat[at] = _signed(value, size)[some] * (1 << low)
        ended = ~some & ~zeros
        k = np.where(ended, end + 1, k + np.where(some, 1, 16))
        over = k > end
        cur = cur + np.where(ended, (1 << run) + value.astype(np.int64), over)
        k = np.where(over, start, k)


def ac_later(coef: np.ndarray, seg: Segments, table: np.ndarray, start: int, end: int, low: int) -> None:
    n_band = end - start + 1
    band = coef[seg.targets, start : end + 1]
    known = band != 0
    zeros = np.zeros((len(band), n_band + 1), np.int16)  # before each place
    np.cumsum(~known, axis=1, out=zeros[:, 1:])
    none = zeros[:, -1].astype(np.int64)
    of_known, of_zero = np.flatnonzero(known.ravel()), np.append(np.flatnonzero(~known.ravel()), 0)
    known_before, zeros_before = (np.concatenate([[0], np.cumsum(x)]) for x in (n_band - none, none))
    zeros = zeros.reshape(-1)
    pos, cur, stop, last = seg.pos, seg.bounds[:-1].copy(), seg.bounds[1:], seg.last
    k, left = np.zeros(len(cur), np.int64), np.zeros(len(cur), np.int64)
    fixes, new = [], []  # (first known coefficient, how many, where their bits are), (place, value)
    while len(cur):
        alive = cur < stop
        if not alive.all():
            seg.ended(pos, cur, stop, last)
            if left[~alive].any():
                raise ValueError("a run goes beyond its segment")
            pos, cur, stop, last, k, left = pos[alive], cur[alive], stop[alive], last[alive], k[alive], left[alive]
            continue
        asleep = left > 0  # in an end-of-band run: only corrections
        symbol, n, rest = _symbol(seg, np.where(asleep, seg.pos[0], pos), table) if not asleep.all() else (np.zeros(len(cur), np.int64),) * 2 + (np.zeros(len(cur), np.uint64),)
        run, size = symbol >> 4, symbol & 15
        some, sixteen = (size > 0) & ~asleep, (symbol == 0xF0) & ~asleep
        ends = ~some & ~sixteen & ~asleep
        take = np.where(some, 1, np.where(ends, run, 0))
        value = _top(rest, take).astype(np.int64)
        pos = np.where(asleep, pos, pos + n + take)
        here, every = zeros[cur * (n_band + 1) + k].astype(np.int64), none[cur]
        want = here + np.where(sixteen, 15, run)
        moves = some | sixteen
        if (moves & (want >= every)).any():
            raise ValueError("a coefficient lies beyond its band")
        to = np.where(moves, of_zero[np.where(moves, zeros_before[cur] + want, -1)] - cur * n_band, n_band)
        many = np.where(moves, (to - k) - (want - here), np.where(asleep, (n_band - k) - (every - here), 0))
        fix = many > 0
        fixes.append(((known_before[cur] + k - here)[fix], many[fix], pos[fix]))
        new.append(((cur * n_band + to)[some], np.where(value[some] > 0, 1 << low, -(1 << low))))
        pos = pos + many
        left = np.where(ends, (1 << run) + value, left - asleep)
        k = np.where(moves, to + 1, np.where(asleep, n_band, k))
        over = k >= n_band
        cur, k = cur + over, np.where(over, 0, k)
    flat = band.reshape(-1)
    first, many, at = (np.concatenate(x) for x in zip(*fixes, strict=True))
    within = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
    where = of_known[np.repeat(first, many) + within]
    if (at + many > 8 * len(seg.data)).any():
        raise ValueError("a scan ends early")
    bit = seg.bits()[np.repeat(at, many) + within].astype(np.int16) << low
    flat[where] += np.where(flat[where] > 0, bit, -bit)
    where, value = (np.concatenate(x) for x in zip(*new, strict=True))
    flat[where] = value
    coef[seg.targets, start : end + 1] = band


# -- writing


def _or(words: np.ndarray, at: np.ndarray, value: np.ndarray) -> None:
    """words[at] |= value for rising ``at``, which may repeat."""
    if len(at):
        first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        words[at[first]] |= np.bitwise_or.reduceat(value, first)


def _put(words: np.ndarray, pos: np.ndarray, value: np.ndarray, n: np.ndarray) -> None:
    """Puts values of n bits (1 to 63) at rising bit positions into big-endian words."""
    top, off = value << (64 - n).astype(np.uint64), pos & 63
    _or(words, pos >> 6, top >> off.astype(np.uint64))
    over = off + n > 64
    _or(words, (pos[over] >> 6) + 1, top[over] << (64 - off[over]).astype(np.uint64))


def _segments_written(seg: np.ndarray, n_seg: int, pos: np.ndarray, value: np.ndarray, n: np.ndarray, total: np.ndarray, last_of: np.ndarray, more: tuple | None = None) -> list[bytes]:
    """Entropy-coded data of each picture from words of bits.

    seg, pos, value, n: of each word its segment, its place as if segments followed each other bit by bit, value and
    length. total: bits of each segment. last_of: each segment's picture. more: (segment, place, value) of single bits.
    """
    size = -(-total // 8)
    begin = np.cumsum(size) - size
    shift = 8 * begin - (np.cumsum(total) - total)
    words = np.zeros(int(size.sum()) // 8 + 2, np.uint64)
    _put(words, pos + shift[seg], value, n)
    if more:
        s, p, v = more
        _put(words, p + shift[s], v.astype(np.uint64), np.ones(len(p), np.int64))
    data = words.astype(">u8").view(np.uint8)[: int(size.sum())].copy()
    ends = begin + size - 1
    data[ends] |= ((1 << (-total % 8)) - 1).astype(np.uint8)  # ones to the end of the byte
    # stuffing, and a restart marker after each segment but a picture's last
    mark = np.concatenate([last_of[1:] == last_of[:-1], [False]]) if n_seg else np.zeros(0, bool)
    number = np.arange(n_seg) - np.searchsorted(last_of, last_of)
    full = data == 0xFF
    extra = full.astype(np.int64)
    extra[ends[mark]] += 2
    at = np.arange(len(data)) + np.cumsum(extra) - extra
    out = np.zeros(len(data) + int(extra.sum()), np.uint8)
    out[at] = data
    behind = at[ends[mark]] + 1 + full[ends[mark]]
    out[behind], out[behind + 1] = 0xFF, 0xD0 + number[mark] % 8
    last = np.flatnonzero(~mark)
    cut = at[ends[last]] + 1 + full[ends[last]]
    raw, a, parts = out.tobytes(), 0, []
    for b in cut.tolist():
        parts.append(raw[a:b])
        a = b
    return parts


def write_dc_first(value: np.ndarray, chain: np.ndarray, seg: np.ndarray, n_seg: int, last_of: np.ndarray) -> list[bytes]:
    """value: in the order of coding; chain: its component; seg: its segment."""
    code, length = codes(DC_LENGTHS, DC_SYMBOLS)
    diff = value.copy()
    for c in np.unique(chain):
        mine = np.flatnonzero(chain == c)
        follows = np.concatenate([[False], seg[mine][1:] == seg[mine][:-1]])
        diff[mine] -= np.where(follows, np.concatenate([[0], value[mine][:-1]]), 0)
    size = SIZE_OF[np.abs(diff)]
    bits = np.where(diff < 0, diff + (1 << size) - 1, diff).astype(np.uint64)
    n = length[size] + size
    word = code[size] << size.astype(np.uint64) | bits
    return _segments_written(seg, n_seg, np.cumsum(n) - n, word, n, np.bincount(seg, n, n_seg).astype(np.int64), last_of)


def write_dc_later(bit: np.ndarray, seg: np.ndarray, n_seg: int, last_of: np.ndarray) -> list[bytes]:
    one = np.ones(len(bit), np.int64)
    return _segments_written(seg, n_seg, np.arange(len(bit)), bit.astype(np.uint64), one, np.bincount(seg, minlength=n_seg), last_of)


def _end_runs(open_end: np.ndarray, empty: np.ndarray, seg: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Blocks where an end-of-band run begins, its length, and each block's run (only of use where its end is open)."""
    goes_on = np.zeros(len(seg), bool)
    goes_on[1:] = empty[1:] & open_end[:-1] & (seg[1:] == seg[:-1])
    begins = open_end & ~goes_on
    run = np.cumsum(begins) - 1
    return np.flatnonzero(begins), np.bincount(run[open_end], minlength=int(begins.sum())), run


def _end_words(many: np.ndarray, code: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    e = SIZE_OF[many] - 1
    return code[e << 4] << e.astype(np.uint64) | (many - (1 << e)).astype(np.uint64), length[e << 4] + e


def write_ac_first(top: np.ndarray, seg: np.ndarray, n_seg: int, last_of: np.ndarray) -> list[bytes]:
    """top: blocks of a band (n, width); seg: each block's segment."""
    code, length = codes(AC_LENGTHS, AC_SYMBOLS)
    n_block, width = top.shape
    at = np.flatnonzero(top.ravel())
    block, place, value = at // width, at % width, top.ravel()[at].astype(np.int64)
    before = np.concatenate([[-1], place[:-1]])
    before[np.concatenate([[True], block[1:] != block[:-1]]) if len(at) else np.zeros(0, bool)] = -1
    run = place - before[: len(at)] - 1
    size = SIZE_OF[np.abs(value)]
    symbol = (run & 15) << 4 | size
    word = code[symbol] << size.astype(np.uint64) | np.where(value < 0, value + (1 << size) - 1, value).astype(np.uint64)
    n = length[symbol] + size
    for k in range(1, 4):  # runs of sixteen zeros first
        far = run >> 4 >= k
        word[far] |= code[0xF0] << n[far].astype(np.uint64)
        n = n + length[0xF0] * far
    final = np.full(n_block, -1)
    final[block] = place  # the last one stays
    count = np.bincount(block, minlength=n_block)
    begins, many, _ = _end_runs(final < width - 1, count == 0, seg)
    end_word, end_n = _end_words(many, code, length)
    upto = np.cumsum(count)
    ends_before = np.searchsorted(begins, np.arange(n_block))
    order = np.empty(len(at) + len(begins), np.int64)
    words, sizes, segs = np.empty(len(order), np.uint64), np.empty(len(order), np.int64), np.empty(len(order), np.int64)
    mine, theirs = np.arange(len(at)) + ends_before[block], upto[begins] + np.arange(len(begins))
    for where, w, s, g in ((mine, word, n, seg[block]), (theirs, end_word, end_n, seg[begins])):
        words[where], sizes[where], segs[where] = w, s, g
    return _segments_written(segs, n_seg, np.cumsum(sizes) - sizes, words, sizes, np.bincount(segs, sizes, n_seg).astype(np.int64), last_of)


def write_ac_later(value: np.ndarray, seg: np.ndarray, n_seg: int, last_of: np.ndarray) -> list[bytes]:
    """value: blocks of a band (n, width) whose magnitudes but for the last bit are known."""
    code, length = codes(AC_LENGTHS, AC_SYMBOLS)
    n_block, width = value.shape
    size = np.abs(value)
    fresh, zero = size == 1, value == 0
    final = np.full(n_block, -1)
    spots = np.flatnonzero(fresh.ravel())
    final[spots // width] = spots % width  # the last one stays
    zeros = np.cumsum(zero, axis=1, dtype=np.int16)
    base = np.zeros((n_block, width), np.int16)
    np.maximum.accumulate((zeros * fresh)[:, :-1], axis=1, out=base[:, 1:])
    since = zeros - base  # zeros since the last fresh one
    sixteen = zero & (since & 15 == 0) & (np.arange(width) < final[:, None])
    event = (fresh | sixteen).ravel()
    at = np.flatnonzero(event)
    block, is_fresh = at // width, fresh.ravel()[at]
    symbol = np.where(is_fresh, (since.ravel()[at].astype(np.int64) & 15) << 4 | 1, 0xF0)
    word = np.where(is_fresh, code[symbol] << np.uint64(1) | (value.ravel()[at] > 0).astype(np.uint64), code[symbol])
    n = length[symbol] + is_fresh
    count = np.bincount(block, minlength=n_block)
    begins, many, run = _end_runs(final < width - 1, final < 0, seg)
    end_word, end_n = _end_words(many, code, length)
    upto = np.cumsum(count)
    ends_before = np.searchsorted(begins, np.arange(n_block))
    n_event = len(at) + len(begins)
    words, sizes, segs = np.empty(n_event, np.uint64), np.empty(n_event, np.int64), np.empty(n_event, np.int64)
    mine, theirs = np.arange(len(at)) + ends_before[block], upto[begins] + np.arange(len(begins))
    for where, w, s, g in ((mine, word, n, seg[block]), (theirs, end_word, end_n, seg[begins])):
        words[where], sizes[where], segs[where] = w, s, g
    # corrections follow the event after them, in their own order
    known = np.flatnonzero(size.ravel() > 1)
    in_block = known // width
    next_event = np.cumsum(event)[known]  # events before a correction
    of = np.where(next_event < upto[in_block], np.minimum(next_event, max(0, len(at) - 1)) + ends_before[in_block], theirs[run[in_block]] if len(theirs) else 0)
    held = np.bincount(of, minlength=n_event)
    after = np.cumsum(sizes)
    pos = after - sizes + np.cumsum(held) - held
    bits = (size.ravel()[known] & 1).astype(np.uint64)
    total = np.bincount(segs, sizes + held, n_seg).astype(np.int64)
    return _segments_written(segs, n_seg, pos, words, sizes, total, last_of, (segs[of], after[of] + np.arange(len(known)), bits))
