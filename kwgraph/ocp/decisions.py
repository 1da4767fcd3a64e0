"""Answers of a designer to the builder's questions; each overrides the automatic choice."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass
class Decisions:
    symmetric: dict[str, bool] = field(default_factory=dict)
    equivalent: dict[str, str] = field(default_factory=dict)
    dropped: set[str] = field(default_factory=set)
    titles: dict[str, tuple[str, ...]] = field(default_factory=dict)

    @classmethod
    def of(cls, answers: dict) -> Decisions:
        known = {k: v for k, v in answers.items() if k in cls.__dataclass_fields__}
        unknown = set(answers) - set(known)
        if unknown:
            raise ValueError(f"no such questions: {sorted(unknown)}")
        return cls(**known)
