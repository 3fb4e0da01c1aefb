"""The component library: named components with parameters found from their signatures."""

from __future__ import annotations

import inspect
from collections.abc import Callable
from dataclasses import dataclass

KINDS = ("blocking", "key", "matcher", "classifier", "balance", "job")


@dataclass(frozen=True)
class Component:
    kind: str
    name: str
    make: Callable

    @property
    def parameters(self) -> dict[str, object]:
        """Parameter -> default; ``...`` where the user must give one."""
        found = inspect.signature(self.make).parameters.values()
        return {p.name: (... if p.default is p.empty else p.default) for p in found if p.kind not in (p.VAR_POSITIONAL, p.VAR_KEYWORD)}


_LIBRARY: dict[tuple[str, str], Component] = {}


def component(kind: str, name: str) -> Callable[[Callable], Callable]:
    """Register a function under a kind and name; users register their own the same way."""
    if kind not in KINDS:
        raise ValueError(f"unknown kind {kind!r}")

    def register(make: Callable) -> Callable:
        _LIBRARY[kind, name] = Component(kind, name, make)
        return make

    return register


def find(kind: str, name: str) -> Component:
    try:
        return _LIBRARY[kind, name]
    except KeyError:
        raise KeyError(f"no {kind} named {name!r}; there are {sorted(n for k, n in _LIBRARY if k == kind)}") from None


def describe_components(kind: str | None = None) -> list[dict[str, object]]:
    return [{"kind": c.kind, "name": c.name, "parameters": c.parameters, "doc": (inspect.getdoc(c.make) or "").split("\n")[0]} for key, c in sorted(_LIBRARY.items()) if kind in (None, key[0])]


def check_parameters(kind: str, name: str, given: dict) -> None:
    known = find(kind, name).parameters
    unknown = sorted(set(given) - set(known))
    if unknown:
        raise ValueError(f"{kind} {name!r} has no parameters {unknown}; it has {sorted(known)}")
