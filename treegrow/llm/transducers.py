"""Sequential transducers over words' symbols: a table of moves, composition, and runs in either direction.

A move reads one symbol and writes one; a symbol without a move is written as it is and the state stays.
Composition is the product of two tables, over the symbols that either knows, so a cascade runs as one
machine.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass


@dataclass(frozen=True)
class Transducer:
    """``moves``: (state, symbol read) -> (next state, symbol written); the first state is 0."""

    moves: dict[tuple[int, str], tuple[int, str]]
    backwards: bool = False

    def step(self, state: int, symbol: str) -> tuple[int, str]:
        return self.moves.get((state, symbol), (state, symbol))

    def run(self, symbols: Iterable[str]) -> list[str]:
        symbols = list(symbols)
        state, out = 0, []
        for x in reversed(symbols) if self.backwards else symbols:
            state, y = self.step(state, x)
            out.append(y)
        return out[::-1] if self.backwards else out


def composed(first: Transducer, second: Transducer, alphabet: Iterable[str]) -> Transducer:
    """One machine that writes what ``second`` writes upon what ``first`` writes; both run in the same direction."""
    if first.backwards != second.backwards:
        raise ValueError("transducers of different directions have no product")
    number, todo, moves = {(0, 0): 0}, [(0, 0)], {}
    alphabet = list(alphabet)
    while todo:
        both = todo.pop()
        for x in alphabet:
            a, y = first.step(both[0], x)
            b, z = second.step(both[1], y)
            if (a, b) not in number:
                number[a, b] = len(number)
                todo.append((a, b))
            moves[number[both], x] = number[a, b], z
    return Transducer(moves, first.backwards)
