"""Statements of an application, which chain into a graph."""

from __future__ import annotations

from dataclasses import dataclass, field, replace


@dataclass(frozen=True)
class Input:
    name: str
    columns: tuple[str, ...]


@dataclass(frozen=True)
class View:
    """``columns``: (name, expression) in order, which the wire keeps. A join view has two sources and an ON condition."""

    name: str
    columns: tuple[tuple[str, str], ...]
    source: str
    where: str | None = None
    left_alias: str | None = None
    right: str | None = None
    right_alias: str | None = None
    how: str | None = None
    on: str | None = None

    @property
    def is_join(self) -> bool:
        return self.right is not None


@dataclass(frozen=True)
class Output:
    name: str
    source: str
    columns: tuple[tuple[str, str], ...]
    group: tuple[str, ...] = ()
    storage: str = "memory"
    shard_by: str | None = None


@dataclass(frozen=True)
class App:
    name: str
    inputs: tuple[Input, ...] = ()
    views: tuple[View, ...] = ()
    outputs: tuple[Output, ...] = ()
    removed: frozenset[str] = field(default_factory=frozenset)

    def view(self, name: str) -> View:
        return next(v for v in self.views if v.name == name)

    def columns_of(self, name: str) -> tuple[str, ...]:
        for i in self.inputs:
            if i.name == name:
                return i.columns
        return tuple(c for c, _ in self.view(name).columns)

    def with_view(self, view: View) -> App:
        return replace(self, views=tuple(view if v.name == view.name else v for v in self.views))


class StreamApp:
    """Builder: ``StreamApp("x").input(...).view(...).join_view(...).output(...).build()``."""

    def __init__(self, name: str):
        self.app = App(name)

    def input(self, name: str, *columns: str) -> StreamApp:
        self.app = replace(self.app, inputs=(*self.app.inputs, Input(name, columns)))
        return self

    def view(self, name: str, source: str, select: dict[str, str], where: str | None = None) -> StreamApp:
        self.app = replace(self.app, views=(*self.app.views, View(name, tuple(select.items()), source, where)))
        return self

    def join_view(self, name: str, left: str, right: str, select: dict[str, str], on: str, how: str = "left_outer", aliases: tuple[str, str] = ("l", "r")) -> StreamApp:
        self.app = replace(self.app, views=(*self.app.views, View(name, tuple(select.items()), left, None, aliases[0], right, aliases[1], how, on)))
        return self

    def output(self, name: str, source: str, select: dict[str, str], group: tuple[str, ...] = (), storage: str = "memory", shard_by: str | None = None) -> StreamApp:
        self.app = replace(self.app, outputs=(*self.app.outputs, Output(name, source, tuple(select.items()), group, storage, shard_by)))
        return self

    def drop(self, *names: str) -> StreamApp:
        """Names that an update removes on purpose."""
        self.app = replace(self.app, removed=self.app.removed | set(names))
        return self

    def build(self) -> App:
        known = {i.name for i in self.app.inputs}
        for v in self.app.views:
            for s in (v.source, v.right):
                if s and s not in known:
                    raise ValueError(f"{v.name} reads {s}, which is not known yet")
            known.add(v.name)
        for o in self.app.outputs:
            if o.source not in known:
                raise ValueError(f"{o.name} reads {o.source}, which is not known")
        return self.app
