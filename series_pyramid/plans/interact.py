"""Interactions: resize, pan, zoom and back, as views of one series over one store and cache."""

from __future__ import annotations

from dataclasses import replace

from ..sources.store import PyramidStore
from . import frontier
from .acceleration import TreeCache
from .columns import View
from .frontier import zoom_level

__all__ = ["Session", "zoom_level"]


class Session:
    """A chart that the user works with: a stack of views, answers (unless ``keep`` is off), and what was fetched so far."""

    def __init__(self, store: PyramidStore, series_id: str, w: int, h: int = 600, cache: TreeCache | None = None, keep: bool = True, **settings):
        self.store, self.cache, self.keep, self.settings = store, cache, keep, settings
        self.info = frontier.info_of(store, series_id)
        self.stack = [View(0, series_id, 0, self.info["n"], w, h)]
        self.answers: dict[tuple, frontier.Answer] = {}

    @property
    def view(self) -> View:
        return self.stack[-1]

    def answer(self) -> frontier.Answer:
        key = (self.view.a, self.view.b, self.view.w)
        if self.cache is None or not self.keep or key not in self.answers:
            self.answers[key] = frontier.query(self.store, self.view, cache=self.cache, info=self.info, **self.settings)
        return self.answers[key]

    def resize(self, w: int) -> frontier.Answer:
        self.stack[-1] = replace(self.view, w=w)
        return self.answer()

    def pan(self, by: int) -> frontier.Answer:
        n = self.info["n"]
        a = min(max(self.view.a + by, 0), n - (self.view.b - self.view.a))
        self.stack[-1] = replace(self.view, a=a, b=a + self.view.b - self.view.a)
        return self.answer()

    def show(self, a: int, b: int, w: int) -> frontier.Answer:
        """Another range and width in place of the present ones."""
        self.stack[-1] = replace(self.view, a=a, b=b, w=w)
        return self.answer()

    def zoom(self, a: int, b: int) -> frontier.Answer:
        self.stack.append(replace(self.view, a=max(a, 0), b=min(b, self.info["n"])))
        return self.answer()

    def back(self) -> frontier.Answer:
        """To the view before the last zoom; its answer is at hand if a cache is."""
        if len(self.stack) > 1:
            self.stack.pop()
        return self.answer()
