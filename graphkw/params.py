"""Parameters of the rewriting methods; the defaults are the setting with the best reported accuracy."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class RewriteParams:
    """N: context length in tokens; d: longest path; m: candidates a keyword; k: rewrites kept; eta, beta: distance and length rewards."""

    N: int = 2
    d: int = 3
    m: int = 10
    k: int = 10
    eta: float = 1.0
    beta: float = 0.33
    #: 'vocabulary' (denominators over all tokens) or 'candidates' (over the next keyword's candidates)
    norm: str = "vocabulary"
    #: how edit and semantic distance combine: 'min', 'sum' or 'weighted' (with ``semantic_weight``)
    combine: str = "min"
    semantic_weight: float = 0.5
    #: 'open' (pattern and length of the open segment: exact) or 'pattern' (as published; exact only for capped rewards)
    state_key: str = "open"
    #: 'full' length of the open segment in the reward, or 'capped' at N + 1
    reward_len: str = "full"
    #: edit distances above this are no candidates
    max_edit: int = 2
    #: matches kept for each segment in searches
    match_limit: int = 300
    #: longest segment of the holistic baseline
    max_segment: int = 3

    def but(self, **changes) -> "RewriteParams":
        return replace(self, **changes)
