"""Parameters of the linking score, in one frozen record that a stored model carries with it."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass


@dataclass(frozen=True)
class LinkConfig:
    """How letters are counted and gaps are scored.

    d_max: largest distance of a counted pair. weight: damping of a distance (`inverse_square`, `inverse`, `uniform`).
    pair_norm: a pair's probability is its share of the pairs at its distance (`pairs`) or its count per letter (`letters`).
    unseen: a pair without a count adds 0 (`neutral`), `floor`, or a smoothed association with `alpha` (`additive`).
    boundary: pairs beyond the sentence add nothing (`truncate`), or `pad_left` and `pad_right` markers are counted and
    scored as letters, and never put out (`pad`). separator: blanks are left out (`drop`) or are letters (`keep`).
    inclusive: a score equal to the threshold links. min_letters: shortest run.
    """

    d_max: int = 5
    weight: str = "inverse_square"
    pair_norm: str = "pairs"
    unseen: str = "neutral"
    floor: float = -10.0
    alpha: float = 0.5
    boundary: str = "truncate"
    pad_left: int = 2
    pad_right: int = 0
    separator: str = "drop"
    inclusive: bool = False
    min_letters: int = 2

    def __post_init__(self):
        for name, allowed in (("weight", ("inverse_square", "inverse", "uniform")), ("pair_norm", ("pairs", "letters")), ("unseen", ("neutral", "floor", "additive")), ("boundary", ("truncate", "pad")), ("separator", ("drop", "keep"))):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} is one of {', '.join(allowed)}, not {getattr(self, name)!r}")
        if self.d_max < 1:
            raise ValueError("d_max is 1 or more")

    def damping(self, d: int) -> float:
        return {"inverse_square": d**-2, "inverse": d**-1, "uniform": 1.0}[self.weight]

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @classmethod
    def from_json(cls, text: str) -> LinkConfig:
        return cls(**json.loads(text))


#: The marker letter of padded sentences; a code point that texts do not hold.
MARKER = "\u0001"
