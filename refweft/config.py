"""Classes, dependency rules and settings of a reconciliation.

Scores are integers in millionths inside the engine, so that thresholds such as
0.70 + 0.10 + 0.05 >= 0.85 do not hang on the order of float additions.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

ONE = 1_000_000


@dataclass(frozen=True)
class ClassSpec:
    """A class of references: atomic attributes by evidence slot, and associations."""

    name: str
    atomics: tuple[str, ...]
    assocs: tuple[str, ...] = ()
    stratum: int = 0  # value-based predecessors have lower strata


@dataclass(frozen=True)
class Dependency:
    """Pairs of class ``src`` bear on pairs of class ``dst``; rv, sb or wb; from evidence level on."""

    src: str
    dst: str
    dep: str
    level: int


CLASSES = (
    ClassSpec("Venue", ("name", "year", "location"), (), 0),
    ClassSpec("Person", ("name", "email", "name_email"), ("coAuthor", "emailContact"), 1),
    ClassSpec("Article", ("title", "pages", "year"), ("authoredBy", "publishedIn"), 2),
)

DEPENDENCIES = (
    Dependency("Person", "Article", "rv", 3),
    Dependency("Venue", "Article", "rv", 3),
    Dependency("Article", "Person", "sb", 3),
    Dependency("Article", "Venue", "sb", 3),
    Dependency("Person", "Person", "wb", 4),
)

ATTRIBUTE_WISE, NAME_EMAIL, ARTICLE, CONTACT = 1, 2, 3, 4
MODES = {"traditional": (False, False), "propagation": (True, False), "enrichment": (False, True), "full": (True, True)}
ALL_CONSTRAINTS = ("coauthors", "names", "accounts")


@dataclass(frozen=True)
class ReconConfig:
    """Settings of one run; defaults are the published ones where they are published.

    evidence: 1 attribute-wise, 2 + names against e-mails, 3 + articles, 4 + contacts.
    mode: traditional, propagation, enrichment or full.
    premerge_keys: by class, the attributes whose equal values unite references
    before the graph is built; (("Person", ("email",)),) folds by address alone, and
    a folded reference then has the values of its least member.
    policy: "typed" wakes real-valued neighbours on a rise and boolean ones on a
    merge, "basic" wakes all.  order: "strata", "priority" (strong first) or "none".
    """

    evidence: int = CONTACT
    mode: str = "full"
    constraints: tuple[str, ...] = ALL_CONSTRAINTS
    classes: tuple[str, ...] = ("Person", "Article", "Venue")
    policy: str = "typed"
    order: str = "strata"
    epsilon: int = 0
    merge_ref: int = 850_000
    merge_val: int = ONE
    insert_threshold: int = 400_000
    beta: int = 100_000
    beta_by_class: tuple[tuple[str, int], ...] = (("Venue", 200_000),)
    gamma: int = 50_000
    t_rv: int = 700_000
    t_rv_by_class: tuple[tuple[str, int], ...] = (("Venue", 100_000),)
    sb_guard: str = "none"  # or "full_names"
    wb_shape: str = "linear"  # or "tapered", "relative"
    taper: int = 3
    negative_rule: str = "if_merged"  # or "always"
    negative_passes: int = 1
    wake_merged: bool = True
    require_atomic: bool = True
    alias_classes: tuple[str, ...] = ("Venue",)
    premerge: bool = True
    premerge_keys: tuple[tuple[str, tuple[str, ...]], ...] = (("Person", ("email", "name")), ("Venue", ("name", "year", "location")))
    derived_non_merge: tuple[tuple[str, str], ...] = ()  # (source, target) classes: a non-merge real-valued source keeps the target apart
    max_contacts: int = 5_000  # contacts of one person that meet pairs under one join key; wider lists are dealt to several
    max_rounds: int = 40
    score_overrides: tuple[tuple[str, Callable], ...] = field(default=(), compare=False)

    def with_(self, **changes) -> ReconConfig:
        return replace(self, **changes)

    @property
    def propagates(self) -> bool:
        return MODES[self.mode][0]

    @property
    def enriches(self) -> bool:
        return MODES[self.mode][1]

    def beta_of(self, cls: str) -> int:
        return dict(self.beta_by_class).get(cls, self.beta)

    def t_rv_of(self, cls: str) -> int:
        return dict(self.t_rv_by_class).get(cls, self.t_rv)

    def dependencies(self) -> tuple[Dependency, ...]:
        return tuple(d for d in DEPENDENCIES if d.level <= self.evidence and d.src in self.classes and d.dst in self.classes)
