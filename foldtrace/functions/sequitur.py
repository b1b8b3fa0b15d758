"""Online grammar induction with repetition exponents, and the byte form of grammars.

A grammar is a list of rule bodies; a body is a list of (symbol, exponent). Symbols from 0 are terminals,
negative ones name rules: -r is rule r; rule 0 is the start. The form is canonical: rules are numbered by
their first visit from the start, so equal sequences give equal bytes.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable, Iterator

Body = list[tuple[int, int]]
GUARD = None


class Folder:
    """One sequence being folded. runs=False is the form without exponents."""

    def __init__(self, runs: bool = True):
        self.runs = runs
        self.sym: list[int | None] = []
        self.rep: list[int] = []
        self.next: list[int] = []
        self.prev: list[int] = []
        self.rule_at: dict[int, int] = {}  # guard node -> rule
        self.guard: dict[int, int] = {}  # rule -> guard node
        self.uses: dict[int, set[int]] = {}
        self.index: dict[tuple, int] = {}
        self.work: deque[tuple[str, int]] = deque()
        self.n_rules = 0
        self.peak = 0
        self._new_rule()

    # nodes -------------------------------------------------------------------------------------
    def _node(self, sym: int | None, rep: int) -> int:
        k = len(self.sym)
        self.sym.append(sym)
        self.rep.append(rep)
        self.next.append(k)
        self.prev.append(k)
        if sym is not None and sym < 0:
            self.uses[-sym].add(k)
        return k

    def _new_rule(self) -> int:
        r = self.n_rules
        self.n_rules += 1
        g = self._node(GUARD, 0)
        self.guard[r], self.rule_at[g], self.uses[r] = g, r, set()
        return r

    def _link(self, a: int, b: int) -> None:
        self.next[a], self.prev[b] = b, a

    def _insert(self, after: int, sym: int, rep: int) -> int:
        k = self._node(sym, rep)
        self._link(k, self.next[after])
        self._link(after, k)
        return k

    def _remove(self, k: int) -> None:
        """Takes node k out; the digrams around it must be forgotten before."""
        self._link(self.prev[k], self.next[k])
        s = self.sym[k]
        if s is not None and s < 0:
            self.uses[-s].discard(k)
            self.work.append(("use", -s))
        self.next[k] = -1

    def _alive(self, k: int) -> bool:
        return self.next[k] >= 0

    # digrams -----------------------------------------------------------------------------------
    def _key(self, a: int) -> tuple | None:
        b = self.next[a]
        if self.sym[a] is GUARD or self.sym[b] is GUARD:
            return None
        return self.sym[a], self.rep[a], self.sym[b], self.rep[b]

    def _forget(self, a: int) -> None:
        key = self._key(a)
        if key is None or self.index.get(key) != a:
            return
        del self.index[key]
        for other in (self.prev[a], self.next[a]):  # an equal digram that overlapped this one stands in
            if self.sym[other] is not GUARD and self._key(other) == key:
                self.index[key] = other
                break

    def _check(self, a: int) -> None:
        key = self._key(a)
        if key is None:
            return
        found = self.index.get(key)
        if found is None:
            self.index[key] = a
        elif found != a and self.next[found] != a and self.next[a] != found:
            self._match(a, found)

    def _whole(self, a: int) -> int | None:
        """The rule of which the digram at a is the whole body."""
        g = self.prev[a]
        if self.sym[g] is GUARD and self.next[self.next[a]] == g:
            return self.rule_at[g] or None
        return None

    def _match(self, a: int, found: int) -> None:
        if (r := self._whole(found)) is not None:
            self._replace(a, r)
        elif (r := self._whole(a)) is not None:
            self.index[self._key(a)] = a
            self._replace(found, r)
        else:
            key = self._key(a)
            r = self._new_rule()
            g = self.guard[r]
            first = self._insert(g, key[0], key[1])
            self._insert(first, key[2], key[3])
            self._replace(found, r)
            self._replace(a, r)
            self.index[key] = first

    def _replace(self, a: int, r: int) -> None:
        """The digram at a becomes rule r."""
        b, p = self.next[a], self.prev[a]
        for k in (p, a, b):
            self._forget(k)
        self._remove(a)
        self._remove(b)
        self._settle(self._insert(p, -r, 1))

    def _settle(self, k: int) -> None:
        """Joins node k with equal neighbours and queues the digrams around it."""
        if self.runs:
            p = self.prev[k]
            if self.sym[p] is not GUARD and self.sym[p] == self.sym[k]:
                for x in (self.prev[p], p, k):
                    self._forget(x)
                self.rep[p] += self.rep[k]
                self._remove(k)
                k = p
            q = self.next[k]
            if self.sym[q] is not GUARD and self.sym[q] == self.sym[k]:
                for x in (self.prev[k], k, q):
                    self._forget(x)
                self.rep[k] += self.rep[q]
                self._remove(q)
        self.work.append(("digram", self.prev[k]))
        self.work.append(("digram", k))
        g = self.prev[k]
        if self.sym[g] is GUARD and self.next[k] == g and self.rule_at[g]:
            self.work.append(("use", self.rule_at[g]))  # a body of one symbol

    # rules that don't pay ----------------------------------------------------------------------
    def _use(self, r: int) -> None:
        if r not in self.guard:
            return
        g, uses = self.guard[r], self.uses[r]
        first = self.next[g]
        if not uses:
            return
        if self.next[first] == g:  # one symbol: its exponent multiplies into every use
            s, e = self.sym[first], self.rep[first]
            for u in sorted(uses):
                if not self._alive(u):
                    continue
                self._forget(self.prev[u])
                self._forget(u)
                at, times = self.prev[u], self.rep[u]
                self._remove(u)
                self._settle(self._insert(at, s, e * times))
            self._drop(r)
        elif len(uses) == 1 and (self.rep[u := next(iter(uses))] == 1):
            last, p, q = self.prev[g], self.prev[u], self.next[u]
            self._forget(p)
            self._forget(u)
            uses.discard(u)
            self.next[u] = -1
            self._link(p, first)
            self._link(last, q)
            self.next[g] = -1
            del self.guard[r], self.rule_at[g], self.uses[r]
            self._settle(first)
            if self._alive(last):
                self._settle(last)

    def _drop(self, r: int) -> None:
        g = self.guard.pop(r)
        k = self.next[g]
        while k != g:
            self._forget(k)
            after = self.next[k]
            s = self.sym[k]
            if s is not None and s < 0:
                self.uses[-s].discard(k)
                self.work.append(("use", -s))
            self.next[k] = -1
            k = after
        self.next[g] = -1
        del self.rule_at[g], self.uses[r]

    # interface ---------------------------------------------------------------------------------
    def feed(self, sym: int, times: int = 1) -> None:
        if not self.runs and times > 1:
            for _ in range(times):
                self.feed(sym)
            return
        self._settle(self._insert(self.prev[self.guard[0]], sym, times))
        work = self.work
        while work:
            what, k = work.popleft()
            if what == "use":
                self._use(k)
            elif self._alive(k):
                self._check(k)
        self.peak = max(self.peak, len(self.index) + len(self.guard))

    def body(self, r: int) -> Body:
        out, g = [], self.guard[r]
        k = self.next[g]
        while k != g:
            out.append((self.sym[k], self.rep[k]))
            k = self.next[k]
        return out

    def rules(self) -> list[Body]:
        return canonical({r: self.body(r) for r in self.guard})


def canonical(rules: dict[int, Body]) -> list[Body]:
    """Rules numbered by first visit, depth first from rule 0; rules without a use are left out."""
    number, order, stack = {0: 0}, [0], [iter(rules[0])]
    while stack:
        for sym, _ in stack[-1]:
            if sym < 0 and -sym not in number:
                number[-sym] = len(order)
                order.append(-sym)
                stack.append(iter(rules[-sym]))
                break
        else:
            stack.pop()
    return [[(-number[-s] if s < 0 else s, n) for s, n in rules[r]] for r in order]


def fold(symbols: Iterable[int], runs: bool = True) -> list[Body]:
    f, last, times = Folder(runs), None, 0
    for s in symbols:
        if s == last:
            times += 1
        else:
            if times:
                f.feed(last, times)
            last, times = s, 1
    if times:
        f.feed(last, times)
    return f.rules()


def expand(rules: list[Body], start: int = 0) -> Iterator[int]:
    """The terminals, left to right, without recursion."""
    stack = [(rules[start], 0, 1)]  # body, place, passes left
    while stack:
        body, k, times = stack.pop()
        if k == len(body):
            if times > 1:
                stack.append((body, 0, times - 1))
            continue
        stack.append((body, k + 1, times))
        s, n = body[k]
        if s >= 0:
            for _ in range(n):
                yield s
        else:
            stack.append((rules[-s], 0, n))


def lengths(rules: list[Body]) -> list[int]:
    """How many terminals each rule gives."""
    out: list[int | None] = [None] * len(rules)
    for r in reversed(topological(rules)):
        out[r] = sum(n * (1 if s >= 0 else out[-s]) for s, n in rules[r])
    return [n or 0 for n in out]


def topological(rules: list[Body]) -> list[int]:
    """Rules reachable from the start, users before used."""
    order, state, stack = [], {0: 0}, [0]
    while stack:
        r = stack[-1]
        if state[r] < len(rules[r]):
            s, _ = rules[r][state[r]]
            state[r] += 1
            if s < 0 and -s not in state:
                state[-s] = 0
                stack.append(-s)
        else:
            order.append(stack.pop())
    return order[::-1]


def window(rules: list[Body], lo: int, hi: int) -> list[int]:
    """Terminals lo <= place < hi, skipping by rule lengths."""
    size, out = lengths(rules), []
    stack = [(0, 0)]  # rule, its first place
    while stack:
        r, at = stack.pop()
        later = []
        for s, n in rules[r]:
            one = 1 if s >= 0 else size[-s]
            end = at + one * n
            if end > lo and at < hi and one:
                first, last = max(0, (lo - at) // one), min(n, -(-(hi - at) // one))
                if s >= 0:
                    later += [(None, s)] * (last - first)
                else:
                    later += [(-s, at + one * k) for k in range(first, last)]
            at = end
        # keep order: terminals and rules are put back reversed
        stack += [x if x[0] is not None else (-1, x[1]) for x in reversed(later)]
        while stack and stack[-1][0] == -1:
            out.append(stack.pop()[1])
    return out


def weights(rules: list[Body]) -> dict[int, int]:
    """How often each terminal comes in the sequence, from the rules alone."""
    weight, out = [0] * len(rules), {}
    weight[0] = 1
    for r in topological(rules):
        for s, n in rules[r]:
            if s >= 0:
                out[s] = out.get(s, 0) + weight[r] * n
            else:
                weight[-s] += weight[r] * n
    return out


def depth(rules: list[Body]) -> int:
    level = [1] * len(rules)
    for r in reversed(topological(rules)):
        level[r] = 1 + max([0, *(level[-s] for s, _ in rules[r] if s < 0)])
    return level[0]


def doubling(k: int) -> list[Body]:
    """The smallest grammar without exponents for one terminal 2**k times: a yardstick for sizes."""
    return [*[[(-(r + 1), 1), (-(r + 1), 1)] for r in range(k)], [(0, 1)]]


def varint(n: int) -> bytes:
    out = bytearray()
    while n >= 128:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def pack(rules: list[Body]) -> bytes:
    out = bytearray(varint(len(rules)))
    for body in rules:
        out += varint(len(body))
        for s, n in body:
            out += varint(s << 1 if s >= 0 else (-s << 1) - 1)
            out += varint(n)
    return bytes(out)


def unpack(data: bytes) -> list[Body]:
    at = 0

    def number() -> int:
        nonlocal at
        n = shift = 0
        while True:
            b = data[at]
            at += 1
            n |= (b & 127) << shift
            shift += 7
            if b < 128:
                return n

    rules = []
    for _ in range(number()):
        body = []
        for _ in range(number()):
            z, n = number(), number()
            body.append((z >> 1 if z % 2 == 0 else -((z + 1) >> 1), n))
        rules.append(body)
    return rules


def paths(rules: list[Body]) -> Iterator[tuple[int, int]]:
    """(terminal, number of its place in the rules): calls of one loop body have one number, whatever the pass."""
    first, at = [], 0
    for body in rules:
        first.append(at)
        at += len(body)
    stack = [(0, 0, 1)]
    while stack:
        r, k, times = stack.pop()
        if k == len(rules[r]):
            if times > 1:
                stack.append((r, 0, times - 1))
            continue
        stack.append((r, k + 1, times))
        s, n = rules[r][k]
        if s >= 0:
            for _ in range(n):
                yield s, first[r] + k
        else:
            stack.append((-s, 0, n))
