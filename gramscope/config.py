"""Parameters of identification."""

from __future__ import annotations

from dataclasses import dataclass

PROB_BASES = ("retained", "all", "order")
PRESETS = ("robust", "shared")


@dataclass(frozen=True)
class IdentifyConfig:
    """Orders and cuts of the models, shortlist, word weight, measure.

    preset: ``robust`` gives grams that a model lacks the weight 0 and the probability ``floor`` inside logarithms;
    ``shared`` sums over common grams only. prob_base: probabilities over the grams kept, over all, or within each order.
    word_reading: words are read as UTF-8 whatever the encoding, or (``guessed``) in the encoding of the pair, which for a test is that of
    the best byte score.
    """

    max_n: int = 4
    max_w: int = 3
    keep_c: int = 1000
    keep_w: int = 500
    t: int = 5
    a: float = 1.0
    measure: str = "mce"
    preset: str = "robust"
    prob_base: str = "retained"
    floor: float = 1e-6
    unit: str = "byte"
    word_reading: str = "utf-8"

    def __post_init__(self) -> None:
        if not 1 <= self.max_n <= 7:
            raise ValueError("max_n must be 1 to 7")
        if self.max_w < 1 or self.keep_c < 1 or self.keep_w < 1 or self.t < 1:
            raise ValueError("max_w, keep_c, keep_w and t must be positive")
        if self.preset not in PRESETS or self.prob_base not in PROB_BASES or self.unit not in ("byte", "char"):
            raise ValueError("unknown preset, prob_base or unit")
        if self.word_reading not in ("utf-8", "guessed"):
            raise ValueError("unknown word_reading")
        if not 0 < self.floor < 1:
            raise ValueError("floor must be between 0 and 1")
        from .plans.measures import MEASURES

        if self.measure not in MEASURES:
            raise ValueError(f"unknown measure {self.measure}")
