"""All parameters of the engine in one frozen object."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Config:
    # thresholds with a published value
    w: float = 1.8  # how much farther than a section's own records a foreign record is
    k: float = 0.127  # of the position distance
    partial: float = 0.6  # share of a section's records that makes it partly right
    min_repeats: int = 3
    min_clique: int = 2
    samples: int = 5
    # weights of the line distance (type, position, attributes) and of the record distance (forest, type, shape,
    # position, attributes); each sums to one
    u: tuple = (1 / 3, 1 / 3, 1 / 3)
    v: tuple = (0.2, 0.2, 0.2, 0.2, 0.2)
    # choices where the method leaves one
    pattern_key: str = "type_pos"
    group_tau: float = 0.35
    overlap: float = 0.5
    tau_floor: float = 0.1
    pairing: str = "all"
    min_pairs: int = 1
    singleton_diversity: float = 0.0
    dinr_floor: float = 0.0
    join_across_markers: bool = False  # one-record sections under one subtree join although marker lines part them
    family_rights: str = "any"  # right markers of a family: "any" that no record has, or all "shared" by its members
    large_ratio: float = 1.5  # records with this times fewer lines than the largest are not looked into
    attr_graded: bool = False  # line attributes of blocks substitute by how much they differ, not by whether
    match_weights: tuple = (1 / 3, 1 / 3, 1 / 3)
    match_threshold: float = 0.5
    clique_overlap: str = "greedy"
    tree: str = "ordered"
    partial_rule: str = "lenient"
    rule_broadcast_mb: int = 8
    # parts that baselines and ablations switch
    use_patterns: bool = True
    use_markers: bool = True
    use_reconcile: bool = True
    use_granularity: bool = True
    use_families: bool = True
    single_section: bool = False
    min_records: int = 1
    partition_rule: str = "cohesion"
    unit: str = "line"
    exact_path: bool = False
    one_way: bool = False

    def __post_init__(self):
        for weights in (self.u, self.v, self.match_weights):
            if min(weights) < 0 or abs(sum(weights) - 1) > 1e-9:
                raise ValueError("weights must not be negative and sum to one")

    def but(self, **changes) -> "Config":
        return replace(self, **changes)


#: Named comparison points: each is the method with some part left out or made simpler.
VARIANTS: dict[str, dict] = {
    "full": {},
    "bl_single_section": {"single_section": True, "use_markers": False, "use_reconcile": False, "use_granularity": False, "use_families": False},
    "bl_patterns_only": {"use_markers": False, "use_reconcile": False, "use_granularity": False, "use_families": False},
    "bl_markers_only": {"use_patterns": False},
    "bl_min_two_records": {"min_records": 2},
    "bl_separator_first": {"partition_rule": "frequency"},
    "bl_tags_only": {"v": (1.0, 0.0, 0.0, 0.0, 0.0), "u": (1.0, 0.0, 0.0)},
    "bl_tokens": {"unit": "token"},
    "bl_exact_path": {"exact_path": True},
    "bl_no_reconcile": {"use_reconcile": False},
    "bl_no_granularity": {"use_granularity": False},
    "bl_no_family": {"use_families": False},
    "bl_one_way_match": {"one_way": True},
}
