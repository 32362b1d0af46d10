"""Settings and results of the whole method."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from rowbridge.functions.text import JOINED, LETTERS_DIGITS_PUNCT, WORD, TokenProfile


@dataclass(frozen=True)
class MatchConfig:
    profile: TokenProfile = WORD
    field_profile: TokenProfile | tuple[TokenProfile, TokenProfile] = WORD
    row_scope: str = "union"
    field_scope: str = "fields_of_side"
    weighting: str = "tfidf"
    k0: int = 10
    step: int = 10
    max_rounds: int = 5
    refine: bool = True
    bands: int = 6
    first_budget: float | None = None
    stop_frac: float | None = None
    sample_rate: float | None = None
    theta: float | None = 0.6
    direction: str = "max"
    match_threshold: float = 0.3
    threshold_stage: str = "before"
    certain_mode: str = "absolute"
    certain_min: float = 0.65
    known: tuple[tuple[str, str], ...] = ()
    soft_q: int = 0
    one_to_one_pairs: bool = False
    seed: int = 0

    @staticmethod
    def worked_example() -> MatchConfig:
        """The settings under which the small two-table example comes out to two decimals."""
        return MatchConfig(field_profile=(JOINED, LETTERS_DIGITS_PUNCT), theta=0.0, direction="right", match_threshold=0.1, k0=3)


@dataclass
class MatchResult:
    matches: DataFrame
    matrix: DataFrame
    pairs: DataFrame
    rounds: list[dict] = field(default_factory=list)
    state: object | None = None
