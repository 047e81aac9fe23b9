"""What Python workers remember between tasks: one operator's words at a time.

Workers are reused, so without this a pipeline's stages would add up their memories.
"""

from __future__ import annotations

from collections.abc import Callable

_HELD: dict[str, Callable[[], None]] = {}


def hold(owner: str, forget: Callable[[], None]) -> None:
    """``owner`` is at work now: all others forget what they hold."""
    for other in [x for x in _HELD if x != owner]:
        _HELD.pop(other)()
    _HELD[owner] = forget
