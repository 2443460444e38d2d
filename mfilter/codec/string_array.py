"""Variable-length strings in one bit array with an index for constant-time access, and its serial-scan variant.

Levels: coarse offsets of groups; for a long group the offsets of all its items; else coarse offsets of chunks in the
group; for a long chunk the offsets of its items; else a table that is keyed by the chunk's lengths, or a serial scan of
the lengths. Group and chunk sizes follow log N and log log N, N being the bits of all strings.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np

from ..functions import codes


class Bits:
    """A bit array in one integer-backed buffer; append only, random reads."""

    def __init__(self, text: str = ""):
        self.text = text

    def __len__(self) -> int:
        return len(self.text)

    def read(self, at: int, n: int) -> str:
        return self.text[at : at + n]

    def pack(self) -> bytes:
        n = -(-len(self.text) // 8)
        return int(self.text.ljust(8 * n, "0") or "0", 2).to_bytes(n, "big")

    @staticmethod
    def unpack(raw: bytes, size: int) -> Bits:
        return Bits(bin(int.from_bytes(b"\1" + raw, "big"))[3 : 3 + size])


@dataclass
class StringArrayIndex:
    """levels=2 is the full scheme, levels=1 groups only; leaf is 'table' or 'scan'; chunk_items overrides log log N."""

    lengths: list[int]
    levels: int = 2
    leaf: str = "table"
    group_items: int | None = None
    chunk_items: int | None = None
    coarse: list[int] = field(default_factory=list)
    group_offsets: dict[int, list[int]] = field(default_factory=dict)
    chunk_coarse: dict[tuple[int, int], int] = field(default_factory=dict)
    chunk_offsets: dict[tuple[int, int], list[int]] = field(default_factory=dict)
    length_codes: dict[tuple[int, int], tuple[int, ...]] = field(default_factory=dict)
    table: dict[tuple[int, ...], list[int]] = field(default_factory=dict)

    def __post_init__(self):
        total = max(4, sum(self.lengths))
        log_n = math.log2(total)
        loglog = max(1.0, math.log2(log_n))
        self.group_items = self.group_items or max(1, math.ceil(log_n))
        self.chunk_items = self.chunk_items or max(1, math.ceil(loglog))
        self.long_group, self.long_chunk = log_n**3, loglog**3
        at = 0
        for g in range(0, len(self.lengths), self.group_items):
            own = self.lengths[g : g + self.group_items]
            self.coarse.append(at)
            number = g // self.group_items
            if sum(own) > self.long_group:
                self.group_offsets[number] = self._offsets(own)
            elif self.levels == 2:
                inner = 0
                for c in range(0, len(own), self.chunk_items):
                    part, key = own[c : c + self.chunk_items], (number, c // self.chunk_items)
                    self.chunk_coarse[key] = inner
                    if sum(part) > self.long_chunk:
                        self.chunk_offsets[key] = self._offsets(part)
                    else:
                        self.length_codes[key] = tuple(part)
                        if self.leaf == "table":
                            self.table.setdefault(tuple(part), self._offsets(part))
                    inner += sum(part)
            else:
                self.length_codes[number, 0] = tuple(own)
            at += sum(own)

    @staticmethod
    def _offsets(lengths) -> list[int]:
        out, at = [], 0
        for n in lengths:
            out.append(at)
            at += n
        return out

    def locate(self, i: int) -> tuple[int, int]:
        """(first bit, length) of string i."""
        if not 0 <= i < len(self.lengths):
            raise IndexError(i)
        group, j = divmod(i, self.group_items)
        at = self.coarse[group]
        if group in self.group_offsets:
            return at + self.group_offsets[group][j], self.lengths[i]
        if self.levels == 1:
            own = self.length_codes[group, 0]
            return at + sum(own[:j]), own[j]
        chunk, r = divmod(j, self.chunk_items)
        key = (group, chunk)
        at += self.chunk_coarse[key]
        if key in self.chunk_offsets:
            return at + self.chunk_offsets[key][r], self.lengths[i]
        own = self.length_codes[key]
        return at + (self.table[own][r] if self.leaf == "table" else sum(own[:r])), own[r]

    def bits(self) -> dict[str, int]:
        """Bits of each component; lengths of a chunk are kept as Elias codes."""
        total = max(4, sum(self.lengths))
        word = max(1, math.ceil(math.log2(total)))
        inner = max(1, math.ceil(math.log2(max(2, self.long_group))))
        small = max(1, math.ceil(math.log2(max(2, self.long_chunk))))
        return {
            "coarse": word * len(self.coarse),
            "group_offsets": word * sum(map(len, self.group_offsets.values())),
            "chunk_coarse": inner * len(self.chunk_coarse),
            "chunk_offsets": inner * sum(map(len, self.chunk_offsets.values())),
            "length_codes": sum(len(codes.encode_elias(n + 1)) for k in self.length_codes.values() for n in k),
            "table": small * sum(map(len, self.table.values())),
        }


class StringArray:
    """Strings of bits, concatenated, with their index."""

    def __init__(self, strings: list[str], **index):
        self.data = Bits("".join(strings))
        self.index = StringArrayIndex([len(s) for s in strings], **index)

    def get(self, i: int) -> str:
        return self.data.read(*self.index.locate(i))


class CounterArray(StringArray):
    """Counters in plain binary: the base array."""

    def __init__(self, counters, **index):
        super().__init__([format(int(c), "b") for c in counters], **index)

    def count(self, i: int) -> int:
        return int(self.get(i), 2)


class ScannedCounters:
    """The compact alternative: coarse offsets of groups and chunks only; a chunk of prefix-free codes is read serially."""

    def __init__(self, counters, encode, decode):
        strings = [encode(int(c)) for c in counters]
        self.data, self.decode = Bits("".join(strings)), decode
        self.index = StringArrayIndex([len(s) for s in strings], leaf="scan")

    def count(self, i: int) -> int:
        group, j = divmod(i, self.index.group_items)
        chunk, r = divmod(j, self.index.chunk_items)
        at = self.index.coarse[group] + self.index.chunk_coarse.get((group, chunk), 0)
        if group in self.index.group_offsets:
            at = self.index.locate(i)[0]
            r = 0
        for _ in range(r):
            _, at = self.decode(self.data.text, at)
        return self.decode(self.data.text, at)[0]


class SlackArray:
    """Counters in plain binary in one buffer of bits, with a slack bit after every 1/eps items.

    An index holds the first bit of every chunk of 1/eps items, and the items' sizes. A counter that grows by a bit moves
    the bits between it and the nearest slack after it by one place, and the offsets of the chunks in between with them;
    after eps' * m insertions, eps' = eps / 2e, the slack is spread anew. A deletion leaves the item its room; after as
    many deletions as the insertions' budget the array is rebuilt, which takes the unused room back."""

    def __init__(self, counters, eps: float = 0.5):
        self.eps, self.step = eps, max(1, round(1 / eps))
        self.pushes: list[int] = []
        self.moved, self.refreshes = 0, -1
        self._spread([int(c) for c in counters])

    def _spread(self, counters: list[int]) -> None:
        self.room = [max(1, c.bit_length()) for c in counters]
        self.budget = max(1, int(self.eps / (2 * math.e) * len(counters)))
        room = np.array(self.room, np.int64)
        chunks = np.add.reduceat(room, range(0, len(room), self.step)) + 1  # the slack bit at the chunk's end
        self.starts, self.slack = (np.cumsum(chunks) - chunks).tolist(), [1] * len(chunks)
        self.size = int(chunks.sum())
        bits, values, ends = np.zeros(self.size, np.uint8), np.array(counters, np.int64), self._places() + room
        for bit in range(int(room.max())):
            some = room > bit
            bits[ends[some] - 1 - bit] = values[some] >> bit & 1
        self.buffer = bytearray(np.packbits(bits).tobytes())
        self.inserted = self.deleted = 0
        self.refreshes += 1

    def _places(self) -> np.ndarray:
        """_place of all items."""
        room, at = np.array(self.room, np.int64), np.arange(len(self.room))
        before = np.cumsum(room) - room
        return np.array(self.starts)[at // self.step] + before - before[at // self.step * self.step]

    def _place(self, i: int) -> int:
        chunk = i // self.step
        return self.starts[chunk] + sum(self.room[chunk * self.step : i])

    def _get(self, at: int, n: int) -> int:
        end = at + n
        return int.from_bytes(self.buffer[at >> 3 : (end + 7) >> 3], "big") >> (-end & 7) & ((1 << n) - 1)

    def _put(self, at: int, n: int, value: int) -> None:
        end, low, high = at + n, at >> 3, (at + n + 7) >> 3
        shift = -end & 7
        part = int.from_bytes(self.buffer[low:high], "big") & ~(((1 << n) - 1) << shift) | value << shift
        self.buffer[low:high] = part.to_bytes(high - low, "big")

    def count(self, i: int) -> int:
        return self._get(self._place(i), self.room[i])

    def counts(self) -> list[int]:
        room, bits = np.array(self.room, np.int64), np.unpackbits(np.frombuffer(self.buffer, np.uint8))
        ends, out = self._places() + room, np.zeros(len(room), np.int64)
        for bit in range(int(room.max())):
            some = room > bit
            out[some] |= bits[ends[some] - 1 - bit].astype(np.int64) << bit
        return out.tolist()

    def _grow(self, i: int) -> bool:
        """One more bit for item i from the nearest slack at or after it; False if there is none."""
        chunk = i // self.step
        with_slack = next((c for c in range(chunk, len(self.slack)) if self.slack[c]), None)
        if with_slack is None:
            return False
        at = self._place(i)
        end = (self.starts[with_slack + 1] if with_slack + 1 < len(self.starts) else self.size) - self.slack[with_slack]
        self._put(at, end - at + 1, self._get(at, end - at))  # the item's new first bit is 0
        self.slack[with_slack] -= 1
        for c in range(chunk + 1, with_slack + 1):
            self.starts[c] += 1
        self.room[i] += 1
        self.moved += end - at
        self.pushes.append(min(len(self.room), (with_slack + 1) * self.step) - 1 - i)
        return True

    def add(self, i: int, by: int = 1) -> None:
        value = max(0, self.count(i) + by)
        while value.bit_length() > self.room[i]:
            if not self._grow(i):
                now = self.counts()
                now[i] = value
                self._spread(now)
                return
        self._put(self._place(i), self.room[i], value)
        self.inserted += by > 0
        self.deleted += by < 0
        if max(self.inserted, self.deleted) >= self.budget:
            self._spread(self.counts())

    def add_many(self, slots: np.ndarray, by: np.ndarray) -> None:
        """add() of one after the other. From a fresh spread, additions up to the first that needs room change neither room
        nor slack, so their spreads are counted and not done; of deletions in a row only the last spread is done."""
        slots, by = np.asarray(slots, np.int64), np.asarray(by, np.int64)
        at, step, n = 0, 1024, len(slots)
        values = None  # the counters while the spread is fresh
        while at < n:
            if self.inserted or self.deleted or min(self.slack) == 0:
                self.add(int(slots[at]), int(by[at]))
                at, values = at + 1, None
                continue
            if values is None:
                values = np.array(self.counts(), np.int64)
            part, w = slots[at : at + step], by[at : at + step]
            grows = w > 0
            turn = np.flatnonzero(grows != grows[0])
            same = int(turn[0]) if len(turn) else len(part)
            part, w = part[:same], w[:same]
            order = np.argsort(part, kind="stable")
            s, run = part[order], np.cumsum(w[order])
            first = np.r_[True, s[1:] != s[:-1]]
            base = (run - w[order])[first]
            after = np.empty(same, np.int64)
            after[order] = values[s] + run - base[np.cumsum(first) - 1]
            alone = (after < 0) | (after >= np.int64(1) << np.array(self.room, np.int64)[part]) if grows[0] else after < 0
            stop = int(np.argmax(alone)) if alone.any() else same
            done = stop // self.budget * self.budget  # whole budgets, each of which ends with a spread
            step = 1024 if stop < same else min(2 * step, 1 << 18)
            if not done:
                for i, x in zip(part[: stop + 1].tolist(), w[: stop + 1].tolist()):
                    self.add(i, x)
                at, values = at + min(stop + 1, same), None
                continue
            np.add.at(values, part[:done], w[:done])
            at += done
            self.refreshes += done // self.budget - 1
            self._spread(values.tolist())

    def bits(self) -> int:
        return self.size
