"""Transposition as a permutation of the binary digits of an address, in passes between block storage and a buffer.

A state is a tuple s: s[p] is the original digit that is now at position p, position 0 the lowest. Moves between storage
and buffer keep whole blocks, so they leave the low ``lg_block`` digits; moves inside a buffer leave all digits from
``lg_buffer`` up.
"""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class DigitStage:
    stage: int
    space: str
    perm: tuple[int, ...]


def target_digits(lg_rows: int, lg_cols: int) -> tuple[int, ...]:
    """Digits of the transposed matrix stored by columns."""
    m = lg_rows + lg_cols
    return tuple(range(lg_rows, m)) + tuple(range(lg_rows))


def pass_count(lg_rows: int, lg_cols: int, lg_block: int, lg_buffer: int) -> int:
    return max(1, -(-min(lg_block, lg_rows, lg_cols) // (lg_buffer - lg_block)))


def plan_digits(lg_rows: int, lg_cols: int, lg_block: int, lg_buffer: int) -> list[DigitStage]:
    """States from the start to the transposed order.

    A pass fetches, next above the block digits, up to lg_buffer - lg_block digits that belong into blocks at the end
    and don't lie there yet; turns them under the digits that are in the block; and stores the blocks anywhere.
    """
    m, swap = lg_rows + lg_cols, lg_buffer - lg_block
    if swap <= 0 and lg_block:
        raise ValueError("the buffer must be larger than a block")
    goal = target_digits(lg_rows, lg_cols)
    state, out = tuple(range(m)), [DigitStage(0, "external1", tuple(range(m)))]
    while state != goal:
        inside = set(goal[:lg_block])
        missing = [d for d in goal[:lg_block] if d not in state[:lg_block]][:swap]
        high = sorted((d for d in state[lg_block:] if d not in missing), key=goal.index)
        fetched = state[:lg_block] + tuple(missing) + tuple(high)
        out.append(DigitStage(len(out), "memory1", fetched))
        size = min(m, lg_buffer)
        window = fetched[:size]
        now = [d for d in window if d in inside]
        rest = [d for d in window if d not in inside]
        ready = [d for d in goal[:lg_block] if d in now]
        low = (ready + rest)[:lg_block]
        turned = tuple(low) + tuple(d for d in window if d not in low) + fetched[size:]
        out.append(DigitStage(len(out), "memory2", turned))
        if set(turned[:lg_block]) == inside and turned[:lg_block] == goal[:lg_block]:
            state = goal
        else:
            state = turned[:lg_block] + tuple(sorted((d for d in turned[lg_block:]), key=goal.index))
        out.append(DigitStage(len(out), "external2" if len(out) % 6 == 3 else "external1", state))
        if len(out) > 9 * m:
            raise ValueError("no plan was found")
    return out


def address(perm: tuple[int, ...], index: int) -> int:
    """Where the element of an original index lies in a state."""
    return sum((index >> d & 1) << p for p, d in enumerate(perm))


def legal(stages: list[DigitStage], lg_block: int, lg_buffer: int) -> bool:
    for a, b in zip(stages, stages[1:], strict=False):
        inside = a.space.startswith("memory") and b.space.startswith("memory")
        if inside and a.perm[lg_buffer:] != b.perm[lg_buffer:] or not inside and a.perm[:lg_block] != b.perm[:lg_block]:
            return False
    return True


def passes_of(stages: list[DigitStage]) -> int:
    return sum(s.space == "memory2" for s in stages)
