"""What a Python worker keeps between tasks: the state of one operator at a time, as stages share their workers."""

from __future__ import annotations

from collections.abc import Callable

_held: dict[str, object] = {}


def only(name: str, make: Callable[[], object] | None = None) -> object:
    """Forget what other operators have kept here, and give what ``name`` has, made now if there is nothing yet."""
    for other in [k for k in _held if k != name]:
        del _held[other]
    if make is not None and name not in _held:
        _held[name] = make()
    return _held.get(name)
