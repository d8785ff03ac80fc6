"""What is known of the attributes: roles, constraints and similarities."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Constraint:
    """Upper bounds on the share of entities with several values and of values with several entities; 0, 0 is hard."""

    p_multi: float = 0.0
    p_shared: float = 0.0

    @property
    def soft(self) -> bool:
        return self.p_multi > 0 or self.p_shared > 0


#: The published rates of the soft attributes.
SOFT = Constraint(0.3, 0.3)


@dataclass(frozen=True)
class AttributeSpec:
    """``similarity``: ``numeric`` (within ``extent``), ``exact``, ``string`` (Jaro-Winkler), ``soft_tfidf``, ``levenshtein``,
    ``phone`` (same digits) or ``address`` (same numbers, then ``soft_tfidf``); below ``cut`` it is 0. ``rule``: different
    values are never one value, so a cluster has one at most. ``appearance``: the similarity of looks, where it differs
    from the logical. ``multi_value_reps``: a representation may stand for several values, so the constraint is soft."""

    name: str
    similarity: str = "numeric"
    extent: float = 10_000_000.0
    cut: float = 0.95
    rule: bool = False
    appearance: str | None = None
    constraint: Constraint = field(default_factory=Constraint)
    multi_value_reps: bool = False

    @property
    def rates(self) -> tuple[float, float] | None:
        """The bounds of a soft constraint, None for a hard one."""
        if self.constraint.soft:
            return self.constraint.p_multi, self.constraint.p_shared
        return (SOFT.p_multi, SOFT.p_shared) if self.multi_value_reps else None


@dataclass(frozen=True)
class Schema:
    """``attributes``: the key first. ``pairs``: the associations that count (all by default)."""

    attributes: tuple[AttributeSpec, ...]
    pairs: tuple[tuple[str, str], ...] | None = None

    @property
    def names(self) -> list[str]:
        return [a.name for a in self.attributes]

    def counted(self) -> list[tuple[int, int]]:
        n = self.names
        every = [(i, j) for i in range(len(n)) for j in range(i + 1, len(n))]
        return every if self.pairs is None else [(i, j) for i, j in every if (n[i], n[j]) in self.pairs or (n[j], n[i]) in self.pairs]


#: The schema of the generated listings: name (key), phone (different numbers are different values), address.
LISTINGS = Schema((AttributeSpec("n"), AttributeSpec("p", rule=True, similarity="exact", appearance="numeric", constraint=SOFT), AttributeSpec("a", constraint=SOFT)))
#: The schema of listings of text, with the published similarities.
TEXT = Schema((
    AttributeSpec("n", "soft_tfidf", cut=0.8), AttributeSpec("p", "phone", cut=0.9, rule=True, appearance="levenshtein", constraint=SOFT),
    AttributeSpec("a", "address", cut=0.8, constraint=SOFT),
))
