"""Small weighted transducers: construction, composition, best path.

A machine reads one symbol an arc, writes one, and adds the arc's weight. It may be
nondeterministic; the value of a tape is that of the heaviest accepting path.
Composition is the product of states with arcs joined on the symbol handed over;
states from which no final state can be reached are dropped.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Hashable, Iterable, Sequence
from dataclasses import dataclass


@dataclass(frozen=True)
class Transducer:
    start: int
    #: (state, symbol read) -> (symbol written, weight, next state) ...
    arcs: dict[tuple[int, str], tuple[tuple[str, float, int], ...]]
    final: frozenset[int]

    def states(self) -> set[int]:
        return {self.start, *(s for s, _ in self.arcs), *(a[2] for out in self.arcs.values() for a in out)}


def machine(start: Hashable, arcs: Iterable[tuple[Hashable, str, str, float, Hashable]], final: Iterable[Hashable]) -> Transducer:
    """A machine from (state, read, written, weight, next) tuples with states of any kind; useless states are dropped."""
    arcs, final = list(arcs), set(final)
    back = defaultdict(set)
    for s, _, _, _, t in arcs:
        back[t].add(s)
    useful, todo = set(final), list(final)
    while todo:
        for s in back[todo.pop()] - useful:
            useful.add(s)
            todo.append(s)
    number: dict[Hashable, int] = {}
    name = lambda s: number.setdefault(s, len(number))
    name(start)
    out = defaultdict(list)
    for s, read, written, weight, t in arcs:
        if s in useful and t in useful:
            out[name(s), read].append((written, weight, name(t)))
    return Transducer(0, {k: tuple(v) for k, v in out.items()}, frozenset(name(s) for s in final))


def compose(a: Transducer, b: Transducer) -> Transducer:
    """The machine that hands what ``a`` writes to ``b``."""
    reads = defaultdict(list)
    for (s, read), out in a.arcs.items():
        reads[s].append((read, out))
    start = (a.start, b.start)
    seen, todo, arcs = {start}, [start], []
    while todo:
        p, q = todo.pop()
        for read, out in reads[p]:
            for handed, w, p2 in out:
                for written, v, q2 in b.arcs.get((q, handed), ()):
                    arcs.append(((p, q), read, written, w + v, (p2, q2)))
                    if (p2, q2) not in seen:
                        seen.add((p2, q2))
                        todo.append((p2, q2))
    return machine(start, arcs, [s for s in seen if s[0] in a.final and s[1] in b.final])


def best(m: Transducer, tape: Sequence[str], grades: Sequence[float] | None = None) -> tuple[float, tuple[str, ...]] | None:
    """Weight and written symbols of the heaviest accepting path, None without one; of equal paths the one whose tape sorts first.

    With ``grades`` the weight of the arc that reads a symbol is multiplied by the symbol's grade.
    """
    front: dict[int, tuple[float, tuple]] = {m.start: (0.0, ())}
    for k, x in enumerate(tape):
        grade = 1.0 if grades is None else grades[k]
        ahead: dict[int, tuple[float, tuple]] = {}
        for s, (w, written) in front.items():
            for y, v, t in m.arcs.get((s, x), ()):
                new, held = w + v * grade, ahead.get(t)
                if held is None or new > held[0] or (new == held[0] and (*_flat(written), y) < _flat(held[1])):
                    ahead[t] = (new, (written, y))
        front = ahead
    ends = [(w, _flat(written)) for s, (w, written) in front.items() if s in m.final]
    return min(ends, key=lambda x: (-x[0], x[1])) if ends else None


def _flat(linked: tuple) -> tuple[str, ...]:
    """The written symbols, kept as linked pairs while paths are followed."""
    out = []
    while linked:
        linked, y = linked
        out.append(y)
    return tuple(reversed(out))
