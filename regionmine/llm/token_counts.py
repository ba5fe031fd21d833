"""Token counts by a finite-state transducer compiled from the merges of a byte-level BPE.

Of a piece read so far only its last token and where that token could still be extended matter.
A state therefore holds the live starts: positions from which the bytes read form a proper path
into the trie of tokens, each with the last token before it and the number of tokens before it,
relative to the tokens of all bytes read. Reading a byte moves every live start one trie step on;
exactly one start completes a token that may follow the token before it (two tokens may follow
each other if merging their bytes yields just these two). A transition's output is the change in
the number of tokens, so the sum of outputs is the count.

States are compiled when first reached and forgotten together when states or moves are many. A
piece longer than a chunk is cut. Every chunk gets a state map of its own, a table from entry state
to end state and output, filled before its predecessors are known: for the states that the machine
can reach at its start when it sets out some bytes earlier (it forgets what lies further back at
nearly every word). The maps compose through a prefix scan in log(chunks) rounds, each of
independent compositions; a chunk is only run again for an entry state that its table lacks.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

NONE = -1
FOREVER = 1 << 40


def byte_letters() -> dict[str, int]:
    """The letters by which a byte-level vocabulary file writes bytes: printable Latin-1 bytes
    stand for themselves, the others follow from code point 256 in order."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class Transducer:
    def __init__(self, merges: list[tuple[bytes, bytes]], most_states: int = 120_000, chunk: int = 2048, set_outs: tuple[int, ...] = (64, 256)) -> None:
        self.chunk, self.most_states, self.set_outs = chunk, most_states, set_outs
        ids = {bytes([b]): b for b in range(256)}
        self.parts: list[tuple[int, int] | None] = [None] * 256
        self.pair: dict[tuple[int, int], int] = {}
        for left, right in merges:
            whole = ids.setdefault(left + right, len(ids))
            if whole == len(self.parts):
                self.parts.append((ids[left], ids[right]))
            self.pair.setdefault((ids[left], ids[right]), whole)
        self.child: dict[int, int] = {}
        self.token = [NONE]
        for token, i in ids.items():
            node = 0
            for b in token:
                node = self.child.setdefault(node << 8 | b, len(self.token))
                if node == len(self.token):
                    self.token.append(NONE)
            self.token[node] = i
        self.follows: dict[tuple[int, int], bool] = {}
        self.forget()

    def forget(self) -> None:
        self.states: list[tuple] = []
        self.number: dict[tuple, int] = {}
        self.moves: dict[int, tuple[int, int]] = {}
        self.start = self._state(((0, NONE, 0),))
        if len(self.follows) > 4 * self.most_states:
            self.follows.clear()

    def _state(self, live: tuple) -> int:
        n = self.number.get(live)
        if n is None:
            n = self.number[live] = len(self.states)
            self.states.append(live)
        return n

    def _spine(self, token: int, side: int) -> list[tuple[int, int]]:
        """Parts of a token along one edge, small to large, each with the id of the part that
        swallows it (ids rise in the order of merges)."""
        out = [(token, FOREVER)]
        while (cut := self.parts[out[-1][0]]) is not None:
            out.append((cut[side], out[-1][0]))
        return out[::-1]

    def may_follow(self, left: int, right: int) -> bool:
        """Whether the seam between two tokens stays: no parts that touch across it merge before
        either is swallowed on its own side. At equal rank the merge further left goes first."""
        known = self.follows.get((left, right))
        if known is not None:
            return known
        a, b = self._spine(left, 1), self._spine(right, 0)
        i = j = 0
        ok = True
        while True:
            (x, x_ends), (y, y_ends) = a[i], b[j]
            cross = self.pair.get((x, y), FOREVER)
            if cross < x_ends and cross <= y_ends and cross < FOREVER:
                ok = False
                break
            if x_ends == y_ends == FOREVER:
                break
            if x_ends <= y_ends:
                i += 1
            else:
                j += 1
        self.follows[(left, right)] = ok
        return ok

    def _move(self, state: int, byte: int) -> tuple[int, int]:
        child, token = self.child, self.token
        live, done = [], None
        for node, last, count in self.states[state]:
            to = child.get(node << 8 | byte)
            if to is None:
                continue
            live.append((to, last, count))
            if done is None and (t := token[to]) >= 0 and (last == NONE or self.may_follow(last, t)):
                done = (t, count + 1)
        last, total = done
        after = tuple((node, before, count - total) for node, before, count in live) + ((0, last, 0),)
        out = self.moves[state << 8 | byte] = (self._state(after), total)
        return out

    def run(self, state: int, data: bytes) -> tuple[int, int]:
        """End state and output over the bytes."""
        moves, total = self.moves, 0
        for b in data:
            state, out = moves.get(state << 8 | b) or self._move(state, b)
            total += out
        return state, total

    def bounded(self) -> None:
        """Forget when too much is held. Numbers of states then change; their tuples do not."""
        if len(self.states) > self.most_states or len(self.moves) > 4 * self.most_states:
            self.forget()

    def run_from(self, live: tuple, data: bytes) -> tuple[tuple, int]:
        """``run`` by the tuples of states, which stay valid when numbers are forgotten."""
        self.bounded()
        end, total = self.run(self._state(live), data)
        return self.states[end], total

    def count(self, piece: bytes) -> int:
        if len(piece) <= self.chunk:
            self.bounded()
            return self.run(self.start, piece)[1]
        fresh = ((0, NONE, 0),)
        maps = []
        for at in range(0, len(piece), self.chunk):
            entries = [fresh] if not at else [self.run_from(fresh, piece[max(0, at - back) : at])[0] for back in self.set_outs]
            maps.append(ChunkMap(self, piece[at : at + self.chunk], entries))
        return scan(maps)[-1].table[fresh][1]


class ChunkMap:
    """State map of some bytes: a table from entry state to (end state, output)."""

    def __init__(self, machine: Transducer, data: bytes, entries: list[tuple]) -> None:
        self.machine, self.data = machine, data
        self.table = {e: machine.run_from(e, data) for e in dict.fromkeys(entries)}

    def __call__(self, state: tuple) -> tuple[tuple, int]:
        if state not in self.table:
            self.table[state] = self.machine.run_from(state, self.data)
        return self.table[state]


class Composed:
    """One map after another, as a table over the entry states of the first."""

    def __init__(self, first, second) -> None:
        self.first, self.second = first, second
        self.table = {e: self._through(e) for e in list(first.table)}

    def _through(self, state: tuple) -> tuple[tuple, int]:
        middle, a = self.first(state)
        end, b = self.second(middle)
        return end, a + b

    def __call__(self, state: tuple) -> tuple[tuple, int]:
        if state not in self.table:
            self.table[state] = self._through(state)
        return self.table[state]


def scan(maps: list) -> list:
    """All prefix compositions, by doubling: log2(len) rounds of independent compositions. No round
    reads bytes, but for entry states that a chunk's own table lacks."""
    step = 1
    while step < len(maps):
        maps = [maps[i] if i < step else Composed(maps[i - step], maps[i]) for i in range(len(maps))]
        step *= 2
    return maps


class Counter:
    """Token counts as the library gives them by default for a byte-level BPE file: added special
    tokens inside a text count as one token and part the text around them."""

    def __init__(self, path: str, pattern: str) -> None:
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        letters = byte_letters()
        merges = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        self.machine = Transducer([tuple(bytes(letters[c] for c in part) for part in m) for m in merges])
        self.split = regex.compile(pattern).findall
        added = sorted((t["content"] for t in spec.get("added_tokens", [])), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, added))) if added else None
        self.pieces: dict[str, int] = {}
        self.units = common.Units(self._solve)

    def _pieces(self, pieces: list[str]) -> int:
        return sum(map(self._piece, pieces))

    def _piece(self, piece: str) -> int:
        n = self.pieces.get(piece)
        if n is None:
            n = self.machine.count(piece.encode())
            if len(piece) <= 64:
                self.pieces[piece] = n
        return n

    def _solve(self, units: list[str]) -> list[int]:
        if len(self.pieces) > 300_000:
            self.pieces.clear()
        odd = []
        if self.special and self.special.search("\n".join(units)):
            odd = [u for u in units if self.special.search(u)]
        solved = {u: len(self.special.findall(u)) + sum(self._pieces(self.split(part)) for part in self.special.split(u) if part) for u in odd}
        order, pieces, ends = common.split_units([u for u in units if u not in solved] if odd else units, self.split)
        counts = list(map(self._piece, pieces))
        solved.update(zip(order, (sum(counts[a:b]) for a, b in zip([0, *ends], ends))))
        return list(map(solved.__getitem__, units))

    def count(self, texts: list[str]) -> Iterator[int]:
        for counts in self.units.of(texts):
            yield sum(counts)


def held_counter(path: str, pattern: str) -> Counter:
    """The counter of this Python worker, which later tasks use again with what it remembers."""
    return common.held(Counter, path, pattern)


def count_tokens(docs: DataFrame, path: str, pattern: str, limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every whole text (null: empty, no tokens).
    Repeated rows stay; an empty table gives an empty result."""
    def make():
        c = held_counter(path, pattern)
        return lambda rows: {"doc_id": rows["doc_id"], "n_bytes": [len(t.encode()) for t in rows["text"]], "n_tokens": list(c.count(rows["text"]))}

    counted = common.arrow_map(common.text_of(docs), make, "doc_id long, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
