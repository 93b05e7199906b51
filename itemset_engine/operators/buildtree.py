"""The compact build tree as compressed ternary nodes in a byte arena.

A logical node has the id difference to its parent (``ditem``) and a partial count (transactions that
end there). Siblings form a binary search tree over ``ditem``; ``suffix`` leads one level down.

Node layouts (first byte is the mask):

* standard: 2 bits removed zero bytes of ditem, 3 bits code of pcount, presence of left, suffix,
  right; then ditem, pcount and the present 5-byte pointers in that order
* chain: pcount code 7, the other 5 bits hold the length; one byte per ditem, then the suffix pointer
* embedded leaf: a pointer field that begins with 255, then ditem (1 byte) and pcount (3 bytes)
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

POINTER = 5
EMBEDDED = 255
CHAIN_FIELD = 31
LEFT, SUFFIX, RIGHT = 0, 1, 2


class Arena:
    """Unpadded chunks of a byte array; freed chunks are reused by size."""

    def __init__(self, start: int = POINTER):
        self.data = bytearray(start)
        self.free: dict[int, list[int]] = {}
        self.live = start

    def store(self, raw: bytes) -> int:
        self.live += len(raw)
        spare = self.free.get(len(raw))
        if spare:
            at = spare.pop()
            self.data[at : at + len(raw)] = raw
        else:
            at = len(self.data)
            if at >= EMBEDDED << 32:
                raise MemoryError("arena addresses are used up")
            self.data += raw
        return at

    def release(self, at: int, size: int) -> None:
        self.live -= size
        self.free.setdefault(size, []).append(at)


def encode_standard(ditem: int, pcount: int, pointers: list[bytes | None]) -> bytes:
    d = max(1, (ditem.bit_length() + 7) // 8)
    p = (pcount.bit_length() + 7) // 8
    if d > 4 or p > 6:
        raise ValueError("value too large for a node")
    code = 4 - p if p <= 4 else p
    mask = (4 - d) << 6 | code << 3 | sum(1 << (2 - k) for k, x in enumerate(pointers) if x is not None)
    return bytes([mask]) + ditem.to_bytes(d, "big") + pcount.to_bytes(p, "big") + b"".join(x for x in pointers if x is not None)


def encode_chain(ditems: list[int], suffix: bytes) -> bytes:
    m = len(ditems)
    return bytes([(m >> 3) << 6 | 7 << 3 | m & 7]) + bytes(ditems) + suffix


def encode_leaf(ditem: int, pcount: int) -> bytes:
    return bytes([EMBEDDED, ditem]) + pcount.to_bytes(3, "big")


def decode(data, at: int) -> tuple:
    """``("node", ditem, pcount, pointers, pointer places, size)`` or ``("chain", ditems, suffix, place, size)``."""
    mask = data[at]
    code = mask >> 3 & 7
    if code == 7:
        m = (mask >> 6) << 3 | mask & 7
        place = at + 1 + m
        return "chain", list(data[at + 1 : place]), bytes(data[place : place + POINTER]), place, 1 + m + POINTER
    d, p = 4 - (mask >> 6), (4 - code if code <= 4 else code)
    k = at + 1 + d
    ditem, pcount = int.from_bytes(data[at + 1 : k], "big"), int.from_bytes(data[k : k + p], "big")
    k += p
    pointers: list[bytes | None] = [None, None, None]
    places = [0, 0, 0]
    for w in range(3):
        if mask >> (2 - w) & 1:
            pointers[w], places[w] = bytes(data[k : k + POINTER]), k
            k += POINTER
    return "node", ditem, pcount, pointers, places, k - at


class TernaryTree:
    """Insert weighted ascending id paths; ``chain_max`` 0 or 1 switches chains off, ``embed`` embedded leaves."""

    def __init__(self, chain_max: int = 15, embed: bool = True):
        if chain_max > CHAIN_FIELD:
            raise ValueError("chain length field has five bits")
        self.chain_max, self.embed = chain_max, embed
        self.arena = Arena()
        self.filled = False

    # the root slot is the first five bytes of the arena

    def insert(self, path, weight: int = 1) -> None:
        data, slot, present, prev, i, n = self.arena.data, 0, self.filled, 0, 0, len(path)
        if not n:
            return
        if not present:
            data[0:POINTER] = self._tail(path, 0, 0, weight)
            self.filled = True
            return
        while True:
            x = path[i] - prev
            if data[slot] == EMBEDDED:
                ditem, pcount = data[slot + 1], int.from_bytes(data[slot + 2 : slot + POINTER], "big")
                if ditem == x and i == n - 1 and pcount + weight < 1 << 24:
                    data[slot : slot + POINTER] = encode_leaf(ditem, pcount + weight)
                    return
                at = self.arena.store(encode_standard(ditem, pcount, [None] * 3))
                data[slot : slot + POINTER] = at.to_bytes(POINTER, "big")
            at = int.from_bytes(data[slot : slot + POINTER], "big")
            node = decode(data, at)
            if node[0] == "chain":
                _, ditems, suffix, place, size = node
                j = 0
                while j < len(ditems) and i + j < n and path[i + j] - prev == ditems[j]:
                    prev = path[i + j]
                    j += 1
                if j == len(ditems) and i + j < n:
                    slot, i = place, i + j
                    continue
                # the path ends on element j - 1, or leaves the chain before element j
                ends = i + j == n
                k = j - 1 if ends else j
                self._split(slot, at, size, ditems, suffix, k, (weight, None) if ends else (0, (path, i + j, prev, weight)))
                return
            _, ditem, pcount, pointers, places, size = node
            if x == ditem:
                if i == n - 1:
                    self._rewrite(slot, at, size, ditem, pcount + weight, pointers)
                    return
                way, prev, i = SUFFIX, path[i], i + 1
            else:
                way = LEFT if x < ditem else RIGHT
            if pointers[way] is None:
                pointers[way] = self._tail(path, i, prev, weight)
                self._rewrite(slot, at, size, ditem, pcount, pointers)
                return
            slot = places[way]

    def _rewrite(self, slot: int, at: int, size: int, ditem: int, pcount: int, pointers: list[bytes | None]) -> None:
        raw = encode_standard(ditem, pcount, pointers)
        if len(raw) == size:
            self.arena.data[at : at + size] = raw
            return
        self.arena.release(at, size)
        self._point(slot, self.arena.store(raw))

    def _point(self, slot: int, at: int) -> None:
        self.arena.data[slot : slot + POINTER] = at.to_bytes(POINTER, "big")

    def _split(self, slot: int, at: int, size: int, ditems: list[int], suffix: bytes, k: int, what: tuple) -> None:
        """Make element ``k`` of a chain a standard node: it gets a partial count or a new sibling."""
        pcount, branch = what
        below = self._run(ditems[k + 1 :], suffix)
        pointers: list[bytes | None] = [None, below, None]
        if branch is not None:
            path, i, prev, weight = branch
            pointers[LEFT if path[i] - prev < ditems[k] else RIGHT] = self._tail(path, i, prev, weight)
        node = self.arena.store(encode_standard(ditems[k], pcount, pointers)).to_bytes(POINTER, "big")
        head = self._run(ditems[:k], node)
        self.arena.release(at, size)
        self.arena.data[slot : slot + POINTER] = head

    def _run(self, ditems: list[int], suffix: bytes) -> bytes:
        """Pointer to nodes with these small ditems, one below the other, ending in ``suffix``."""
        if not ditems:
            return suffix
        raw = encode_chain(ditems, suffix) if len(ditems) > 1 else encode_standard(ditems[0], 0, [None, suffix, None])
        return self.arena.store(raw).to_bytes(POINTER, "big")

    def _tail(self, path, i: int, prev: int, weight: int) -> bytes:
        """Pointer field for the rest of a path: chains as long as allowed, and a leaf with the weight."""
        steps = [b - a for a, b in zip([prev, *path[i:-1]], path[i:])]
        last = steps.pop()
        if self.embed and last < 256 and weight < 1 << 24:
            field = encode_leaf(last, weight)
        else:
            field = self.arena.store(encode_standard(last, weight, [None] * 3)).to_bytes(POINTER, "big")
        groups, run = [], []
        for s in steps:
            if s < 256 and self.chain_max > 1:
                run.append(s)
                if len(run) == self.chain_max:
                    groups.append(run)
                    run = []
            else:
                groups += [run, [s]] if run else [[s]]
                run = []
        if run:
            groups.append(run)
        for g in reversed(groups):
            field = self._run(g, field) if len(g) > 1 else self.arena.store(encode_standard(g[0], 0, [None, field, None])).to_bytes(POINTER, "big")
        return field

    def visit(self) -> Iterator[tuple[bool, int, int]]:
        """Depth-first, siblings ascending: ``(True, id, pcount)`` on entering a node, ``(False, id, 0)`` on leaving it."""
        if not self.filled:
            return
        data = self.arena.data
        todo: list[tuple] = [("slot", bytes(data[0:POINTER]), 0)]
        while todo:
            op, a, b = todo.pop()
            if op == "leave":
                yield False, a, 0
                continue
            if op == "enter":
                yield True, a, b
                continue
            field, parent = a, b
            if field[0] == EMBEDDED:
                item = parent + field[1]
                yield True, item, int.from_bytes(field[2:], "big")
                yield False, item, 0
                continue
            node = decode(data, int.from_bytes(field, "big"))
            if node[0] == "chain":
                items = []
                for d in node[1]:
                    parent += d
                    items.append(parent)
                    yield True, parent, 0
                todo += [("leave", item, 0) for item in items]
                todo.append(("slot", node[2], parent))
                continue
            _, ditem, pcount, pointers, _, _ = node
            item = parent + ditem
            if pointers[RIGHT] is not None:
                todo.append(("slot", pointers[RIGHT], parent))
            todo.append(("leave", item, 0))
            if pointers[SUFFIX] is not None:
                todo.append(("slot", pointers[SUFFIX], item))
            todo.append(("enter", item, pcount))
            if pointers[LEFT] is not None:
                todo.append(("slot", pointers[LEFT], parent))

    def kinds(self) -> dict[str, int]:
        """Numbers of physical nodes by kind, of tree nodes, of pointers, of chains by length, and live bytes."""
        out = {"standard": 0, "embedded": 0, "chain": 0, "nodes": 0, "pointers": 0, "chainable": 0, "bytes": self.arena.live - POINTER}
        todo = [bytes(self.arena.data[0:POINTER])] if self.filled else []
        while todo:
            field = todo.pop()
            if field[0] == EMBEDDED:
                out["embedded"] += 1
                out["nodes"] += 1
                continue
            node = decode(self.arena.data, int.from_bytes(field, "big"))
            if node[0] == "chain":
                m = len(node[1])
                out["chain"] += 1
                out["nodes"] += m
                out["chainable"] += m
                out["pointers"] += 1
                out[f"chain_{m:02d}"] = out.get(f"chain_{m:02d}", 0) + 1
                todo.append(node[2])
                continue
            _, ditem, pcount, pointers, _, _ = node
            out["standard"] += 1
            out["nodes"] += 1
            some = [x for x in pointers if x is not None]
            out["pointers"] += len(some)
            out["chainable"] += ditem < 256 and not pcount and pointers[LEFT] is None and pointers[RIGHT] is None and pointers[SUFFIX] is not None
            todo += some
        return out


class FlatPaths:
    """Paths in one array of ids, of which each becomes a list only while it is inserted."""

    def __init__(self, flat: np.ndarray, bounds: np.ndarray):
        self.flat, self.bounds = flat, bounds

    def __len__(self) -> int:
        return len(self.bounds) - 1

    def __getitem__(self, k: int) -> list[int]:
        return self.flat[self.bounds[k] : self.bounds[k + 1]].tolist()

    def key(self, k: int) -> bytes:
        """Sorts as the list does, in four bytes an id."""
        return self.flat[self.bounds[k] : self.bounds[k + 1]].astype(">u4").tobytes()


def insertion_order(paths: list | FlatPaths, weights: list, order: str) -> list[int]:
    """Indices of ``paths`` in the order of insertion; it shapes the sibling trees, not the logical tree."""
    n = range(len(paths))
    if order == "arrival":
        return list(n)
    by = sorted(n, key=getattr(paths, "key", lambda k: list(paths[k])))
    if order == "lexicographic":
        return by
    if order == "count_desc":
        return sorted(by, key=lambda k: -weights[k])
    if order == "balanced":
        out, todo = [], [(0, len(by))]
        while todo:
            lo, hi = todo.pop()
            if lo < hi:
                mid = (lo + hi) // 2
                out.append(by[mid])
                todo += [(mid + 1, hi), (lo, mid)]
        return out
    raise ValueError(f"unknown order {order!r}")


def build(paths: list | FlatPaths, weights: list, chain_max: int = 15, embed: bool = True, order: str = "lexicographic") -> TernaryTree:
    tree = TernaryTree(chain_max, embed)
    for k in insertion_order(paths, weights, order):
        tree.insert([int(x) for x in paths[k]], int(weights[k]))
    return tree
