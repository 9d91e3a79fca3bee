"""When views are propagated and refreshed, on the engine's logical clock."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import TYPE_CHECKING

if TYPE_CHECKING:
    from deferview.engine import Engine


@dataclass
class OnDemand:
    """Nothing by itself."""

    def tick(self, engine: Engine, view: str) -> None:
        return None

    def before_read(self, engine: Engine, view: str) -> None:
        return None


@dataclass
class OnQuery(OnDemand):
    """Refresh before each reading, in full or in part."""

    kind: str = "full"

    def before_read(self, engine: Engine, view: str) -> None:
        engine.refresh(view) if self.kind == "full" else engine.partial_refresh(view)


@dataclass
class Periodic(OnDemand):
    """Refresh every m ticks."""

    m: int = 24

    def tick(self, engine: Engine, view: str) -> None:
        if engine.clock % self.m == 0:
            engine.refresh(view)


@dataclass
class PropagateThenRefresh(OnDemand):
    """Policy 1: propagate every k ticks, refresh every m; the view is then up to date."""

    k: int = 1
    m: int = 24

    def __post_init__(self) -> None:
        if not 0 < self.k < self.m:
            raise ValueError("needs 0 < k < m")

    def tick(self, engine: Engine, view: str) -> None:
        if engine.clock % self.m == 0:
            engine.refresh(view)
        elif engine.clock % self.k == 0:
            engine.propagate(view)


@dataclass
class PropagateThenPartial(PropagateThenRefresh):
    """Policy 2: propagate every k ticks, apply every m; least downtime, a lag of at most k.

    The waiting change of the last propagation is applied before the next one, so
    nothing but the application happens while the view is blocked.
    """

    def tick(self, engine: Engine, view: str) -> None:
        if engine.clock % self.m == 0:
            engine.partial_refresh(view)
        if engine.clock % self.k == 0:
            engine.propagate(view)


@dataclass
class IdlePropagate(OnDemand):
    """Propagate whenever the load probe says that the system is idle."""

    idle: Callable[[int], bool] = lambda now: False

    def tick(self, engine: Engine, view: str) -> None:
        if self.idle(engine.clock) and engine.log_rows(view):
            engine.propagate(view)


@dataclass
class LazyApply(OnDemand):
    """Propagate every k ticks, apply only when the view is read, in full or in part."""

    k: int = 1
    kind: str = "partial"

    def tick(self, engine: Engine, view: str) -> None:
        if engine.clock % self.k == 0:
            engine.propagate(view)

    def before_read(self, engine: Engine, view: str) -> None:
        engine.refresh(view) if self.kind == "full" else engine.partial_refresh(view)
