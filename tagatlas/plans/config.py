"""All settings of the engine in one place."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class EngineConfig:
    """Defaults are the readings the library builds; the other values keep the alternatives open.

    ``floor`` is the least similarity for absorption; ``strict`` asks for more than the threshold
    instead of as much. ``activation`` and ``check_every`` count messages. ``candidates`` tells whether
    inactive events are searched too. ``prune="cooccur"`` searches only events that share a message
    with the tag. ``enable`` names the adjustments of active tags and events that are made.
    ``merge_arity="fold"`` merges a parent's children one after the other instead of all at once.
    """

    word_weight: float = 0.3
    tag_weight: float = 0.7
    include_self: bool = True
    renormalize: bool = False
    weighting: str = "tf"
    activation: int = 30
    check_every: int = 30
    check_origin: str = "birth"
    floor: float = 0.5
    strict: bool = False
    candidates: str = "active"
    prune: str = "none"
    term_order: str = "product"
    enable: tuple[str, ...] = ("split", "merge")
    merge_order: str = "components"
    merge_arity: str = "nary"
    promote: bool = True
    mode: str = "exact"

    def __post_init__(self) -> None:
        if abs(self.word_weight + self.tag_weight - 1) > 1e-9 or min(self.word_weight, self.tag_weight) < 0:
            raise ValueError("the similarity weights must be nonnegative and sum to 1")
        if self.activation < 0 or self.check_every < 1:
            raise ValueError("activation must be 0 or more and check_every 1 or more")
        if self.merge_arity not in ("nary", "fold"):
            raise ValueError("merge_arity is nary or fold")
