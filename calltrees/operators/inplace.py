"""Operations in place: one name for a profile that changes, whoever holds it."""

from __future__ import annotations

from collections.abc import Callable

from calltrees.model import CallProfile
from calltrees.operators.combine import combine


class LiveProfile:
    """Holds a profile.  Plans don't change, so an operation in place puts the new profile where the old one was: every holder sees it, and the old
    plan is free to go.  ``profile`` is the present one; its methods and attributes are reached through the holder."""

    def __init__(self, profile: CallProfile):
        self.profile = profile

    def __getattr__(self, name: str):
        if name == "profile":
            raise AttributeError(name)
        return getattr(self.profile, name)

    def apply(self, step: Callable[..., CallProfile], *args, **kwargs) -> LiveProfile:
        """Any operation that takes a profile and gives one, in place: a filter, a regrouping, a derivation."""
        self.profile = step(self.profile, *args, **kwargs)
        return self

    def _with(self, op: str, other: CallProfile | LiveProfile) -> LiveProfile:
        return self.apply(combine, other.profile if isinstance(other, LiveProfile) else other, op)

    def __iadd__(self, other: CallProfile | LiveProfile) -> LiveProfile:
        return self._with("add", other)

    def __isub__(self, other: CallProfile | LiveProfile) -> LiveProfile:
        return self._with("sub", other)

    def __imul__(self, other: CallProfile | LiveProfile) -> LiveProfile:
        return self._with("mul", other)

    def __itruediv__(self, other: CallProfile | LiveProfile) -> LiveProfile:
        return self._with("div", other)
