"""A segmentation model: weights of span features for each label, of label after label, and span lengths."""

from __future__ import annotations

import json
from dataclasses import dataclass

import numpy as np

from segmatch.operators.features import CHEAP


@dataclass
class Model:
    """``state[y, f]``; ``step[y_before, y]`` with a last row for the start; ``longest[y]``. Features: the cheap ones, then dictionaries."""

    labels: list[str]
    dicts: list[str]
    state: np.ndarray
    step: np.ndarray
    longest: np.ndarray

    @property
    def features(self) -> list[str]:
        return [*CHEAP, *self.dicts]

    @property
    def top(self) -> int:
        return int(self.longest.max())

    @classmethod
    def zero(cls, labels: list[str], dicts: list[str], longest: dict[str, int]) -> Model:
        m = len(labels)
        return cls(labels, dicts, np.zeros((m, len(CHEAP) + len(dicts))), np.zeros((m + 1, m)), np.array([longest[y] for y in labels]))

    @classmethod
    def by_hand(cls, entities: dict[str, str], longest: int = 4) -> Model:
        """A small fixed model: entities label -> dictionary; ``other`` spans are single units."""
        labels, dicts = [*entities, "other"], list(entities.values())
        out = cls.zero(labels, dicts, {**dict.fromkeys(entities, longest), "other": 1})
        for y, (label, d) in enumerate(entities.items()):
            del label
            out.state[y, : len(CHEAP)] = [-1.0, 0.5, 0.2, 0.0, -0.1]
            out.state[y, len(CHEAP) + dicts.index(d)] = 2.0
            out.step[y, y] = -1.0
        out.state[-1, CHEAP.index("single")] = 0.05
        return out

    def without_dicts(self) -> Model:
        state = self.state.copy()
        state[:, len(CHEAP) :] = 0
        return Model(self.labels, self.dicts, state, self.step, self.longest)

    def to_json(self) -> str:
        return json.dumps({"labels": self.labels, "dicts": self.dicts, "state": self.state.tolist(), "step": self.step.tolist(), "longest": self.longest.tolist()})

    @classmethod
    def from_json(cls, text: str) -> Model:
        x = json.loads(text)
        return cls(x["labels"], x["dicts"], np.array(x["state"]), np.array(x["step"]), np.array(x["longest"]))
