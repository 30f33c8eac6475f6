"""Regular expressions over bytes to one minimal deterministic automaton, and its vectorised scan."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

ALL = (1 << 256) - 1


def _mask(chars) -> int:
    return sum(1 << c for c in set(chars))


class _Nfa:
    """Thompson construction; fragments are (entry, exit) pairs of states."""

    def __init__(self) -> None:
        self.eps: list[list[int]] = []
        self.edge: list[tuple[int, int] | None] = []

    def state(self) -> int:
        self.eps.append([])
        self.edge.append(None)
        return len(self.eps) - 1

    def chars(self, mask: int) -> tuple[int, int]:
        a, b = self.state(), self.state()
        self.edge[a] = (mask, b)
        return a, b

    def empty(self) -> tuple[int, int]:
        a = self.state()
        return a, a

    def then(self, x, y):
        self.eps[x[1]].append(y[0])
        return x[0], y[1]

    def either(self, parts):
        a, b = self.state(), self.state()
        for x in parts:
            self.eps[a].append(x[0])
            self.eps[x[1]].append(b)
        return a, b

    def repeat(self, make, low: int, high: int | None):
        out = self.empty()
        for _ in range(low):
            out = self.then(out, make())
        if high is None:
            a, b, x = self.state(), self.state(), make()
            for p, q in ((a, x[0]), (a, b), (x[1], x[0]), (x[1], b)):
                self.eps[p].append(q)
            return self.then(out, (a, b))
        for _ in range(high - low):
            x = make()
            out = self.then(out, self.either([x, self.empty()]))
        return out


class _Parser:
    """Literals, \\xHH and escaped characters, [classes], (groups), |, ?, *, +, {m}, {m,}, {m,n}."""

    def __init__(self, nfa: _Nfa, text: str, fold: bool) -> None:
        self.nfa, self.text, self.at, self.fold = nfa, text, 0, fold

    def peek(self) -> str:
        return self.text[self.at : self.at + 1]

    def take(self) -> str:
        self.at += 1
        return self.text[self.at - 1]

    def char(self) -> int:
        c = self.take()
        if c != "\\":
            return ord(c)
        c = self.take()
        if c == "x":
            self.at += 2
            return int(self.text[self.at - 2 : self.at], 16)
        return {"n": 10, "t": 9, "r": 13}.get(c, ord(c))

    def folded(self, mask: int) -> int:
        if self.fold:
            for c in range(65, 91):
                if mask >> c & 1 or mask >> (c + 32) & 1:
                    mask |= 1 << c | 1 << (c + 32)
        return mask

    def klass(self) -> int:
        flip, chars = self.peek() == "^", []
        self.at += flip
        while self.peek() != "]":
            a = self.char()
            if self.peek() == "-" and self.text[self.at + 1] != "]":
                self.at += 1
                chars += range(a, self.char() + 1)
            else:
                chars.append(a)
        self.at += 1
        return ALL & ~self.folded(_mask(chars)) if flip else self.folded(_mask(chars))

    def alternatives(self):
        parts = [self.sequence()]
        while self.peek() == "|":
            self.at += 1
            parts.append(self.sequence())
        return self.nfa.either(parts) if len(parts) > 1 else parts[0]

    def sequence(self):
        out = self.nfa.empty()
        while self.peek() and self.peek() not in "|)":
            out = self.nfa.then(out, self.repeated())
        return out

    def atom(self):
        if self.peek() == "(":
            self.at += 1
            out = self.alternatives()
            self.at += 1
            return out
        if self.peek() == "[":
            self.at += 1
            return self.nfa.chars(self.klass())
        return self.nfa.chars(self.folded(1 << self.char()))

    def repeated(self):
        start = self.at
        self.atom()  # a first reading finds where the atom ends; each copy is parsed anew
        end = self.at
        low, high = 1, 1
        if self.peek() and self.peek() in "?*+":
            low, high = {"?": (0, 1), "*": (0, None), "+": (1, None)}[self.take()]
        elif self.peek() == "{":
            close = self.text.index("}", self.at)
            a, comma, b = self.text[self.at + 1 : close].partition(",")
            low, high = int(a), (int(b) if b else None) if comma else int(a)
            self.at = close + 1
        after = self.at

        def again():
            self.at = start
            out = self.atom()
            assert self.at == end
            return out

        out = self.nfa.repeat(again, low, high)
        self.at = after
        return out


@dataclass(frozen=True)
class Dfa:
    classes: np.ndarray  # 256 -> class of bytes that no rule tells apart
    next: np.ndarray  # state x class -> state
    accepts: np.ndarray  # state -> bit set of rules
    start: int
    dead: int  # state without a way to accept, or -1

    @property
    def resets(self) -> np.ndarray:
        """Bytes after which the automaton is at its start, whatever came before."""
        return (self.next == self.start).all(axis=0)[self.classes]


def compile_rules(rules: list[tuple[str, bool]], anchored: bool) -> Dfa:
    """One automaton for all rules (pattern, either case); bit i of accepts is rule i. Not anchored: matches begin anywhere."""
    nfa = _Nfa()
    root, final = nfa.state(), {}
    for i, (text, fold) in enumerate(rules):
        parser = _Parser(nfa, text, fold)
        a, b = parser.alternatives()
        if parser.at != len(text):
            raise ValueError(f"cannot read the rule from {parser.at}: {text!r}")
        nfa.eps[root].append(a)
        final[b] = i
    masks = sorted({e[0] for e in nfa.edge if e})
    signs: dict[tuple, int] = {}
    classes = np.array([signs.setdefault(tuple(m >> c & 1 for m in masks), len(signs)) for c in range(256)], np.uint8)
    sample = [int(np.flatnonzero(classes == k)[0]) for k in range(len(signs))]

    closed: dict[int, frozenset] = {}

    def closure(s: int) -> frozenset:
        if s not in closed:
            seen, todo = {s}, [s]
            while todo:
                for t in nfa.eps[todo.pop()]:
                    if t not in seen:
                        seen.add(t)
                        todo.append(t)
            closed[s] = frozenset(x for x in seen if nfa.edge[x] or x in final)
        return closed[s]

    first = closure(root)
    moves = {s: [e[1] if e and e[0] >> c & 1 else -1 for c in sample] for s, e in enumerate(nfa.edge)}
    ids, rows, todo = {first: 0}, [], [first]
    for now in todo:
        row = []
        for k in range(len(sample)):
            goal = set(() if anchored else first)
            for s in now:
                if moves[s][k] >= 0:
                    goal |= closure(moves[s][k])
            key = frozenset(goal)
            if key not in ids:
                ids[key] = len(ids)
                todo.append(key)
            row.append(ids[key])
        rows.append(row)
    step = np.array(rows, np.int64)
    accepts = np.array([sum(1 << r for r in {final[s] for s in state if s in final}) for state in todo], np.int64)
    part = np.unique(accepts, return_inverse=True)[1].reshape(-1)
    while True:  # Moore's refinement
        _, finer = np.unique(np.column_stack([part, part[step]]), axis=0, return_inverse=True)
        finer = finer.reshape(-1)
        if finer.max() == part.max():
            break
        part = finer
    order = np.argsort(np.array([int(accepts[part == p][0] != 0) for p in range(part.max() + 1)]), kind="stable")
    name = np.empty_like(order)
    name[order] = np.arange(len(order))  # accepting states have the highest numbers
    part = name[part]
    keep = np.array([np.flatnonzero(part == p)[0] for p in range(part.max() + 1)])
    step, accepts = part[step[keep]], accepts[keep]
    stuck = np.flatnonzero((step == np.arange(len(step))[:, None]).all(axis=1) & (accepts == 0))
    return Dfa(classes, step.astype(np.int32), accepts, int(part[0]), int(stuck[0]) if anchored and len(stuck) else -1)


def longest(dfa: Dfa, rows: list[list[int]], good: list[bool], data: bytes, at: int) -> int:
    """End of the longest match that begins at `at`, or -1."""
    state, end = dfa.start, at if good[dfa.start] else -1
    for i in range(at, len(data)):
        state = rows[state][data[i]]
        if state == dfa.dead:
            break
        if good[state]:
            end = i + 1
    return end


def by_byte(dfa: Dfa) -> tuple[list[list[int]], list[bool]]:
    return dfa.next[:, dfa.classes].tolist(), (dfa.accepts != 0).tolist()


def scan(dfa: Dfa, data: np.ndarray, lane: int = 1024, few: int = 24) -> tuple[np.ndarray, np.ndarray]:
    """(positions, rule bits) of accepting steps of a not anchored automaton over the bytes, in one pass.

    The bytes are cut into lanes after reset bytes, where the state is known, and all lanes advance together.
    The bytes before the first reset byte belong to the first lane; a lane without one is as long as it has to be.
    """
    n, width = len(data), dfa.next.shape[1]
    if not n:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    flat = (dfa.next.astype(np.int64) * width).reshape(-1)
    low = int((dfa.accepts == 0).sum()) * width  # accepting states are at and above this
    codes = dfa.classes[data]
    resets = np.flatnonzero(dfa.resets[data])
    wanted = np.searchsorted(resets, np.arange(lane, n, lane))
    cuts = np.unique(np.concatenate([[0], resets[wanted[wanted < len(resets)]] + 1, [n]]))
    starts, sizes = cuts[:-1], np.diff(cuts)
    order = np.argsort(-sizes, kind="stable")
    starts, sizes = starts[order], sizes[order]
    active = np.searchsorted(-sizes, -np.arange(int(sizes[0])), side="left")  # lanes longer than the step
    state = np.full(len(starts), dfa.start * width, np.int64)
    at, bits, step = [], [], 0
    for step, m in enumerate(active.tolist()):
        if m < few:
            break
        state = flat[state[:m] + codes[starts[:m] + step]]
        if (state >= low).any():
            hit = np.flatnonzero(state >= low)
            at.append(starts[hit] + step)
            bits.append(dfa.accepts[state[hit] // width])
    else:
        step = len(active)
    if step < len(active):  # the few long lanes that are left
        rows, good = by_byte(dfa)
        accepts = dfa.accepts.tolist()
        for k in range(int(active[step])):
            s, found, mask = int(state[k]) // width, [], []
            for i, c in enumerate(data[starts[k] + step : starts[k] + sizes[k]].tolist(), int(starts[k]) + step):
                s = rows[s][c]
                if good[s]:
                    found.append(i)
                    mask.append(accepts[s])
            at.append(np.array(found, np.int64))
            bits.append(np.array(mask, np.int64))
    return (np.concatenate(at), np.concatenate(bits)) if at else (np.empty(0, np.int64), np.empty(0, np.int64))
