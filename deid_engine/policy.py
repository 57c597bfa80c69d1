"""Attribute roles, the three de-identification options, and what each does with spans and columns."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

ROLES = ("direct", "indirect", "sensitive", "free")


class UntypedSpansError(ValueError):
    """Statistical de-identification needs typed spans; a binary classifier gives none."""


@dataclass(frozen=True)
class AttributePolicy:
    roles: dict[str, str] = field(default_factory=dict)

    def __post_init__(self):
        bad = {r for r in self.roles.values()} - set(ROLES)
        if bad:
            raise ValueError(f"unknown roles {sorted(bad)}")

    def of(self, *roles: str) -> list[str]:
        return [a for a, r in self.roles.items() if r in roles]

    def actions(self, option: str, direct: str = "mask") -> dict[str, str]:
        """Rewriting action by label for an option: full, partial or statistical."""
        by_role = {
            "full": {"direct": direct, "indirect": "remove"},
            "partial": {"direct": direct, "indirect": "keep"},
            "statistical": {"direct": direct, "indirect": "generalise"},
        }[option]
        if option == "statistical" and "PROTECTED" in self.roles:
            raise UntypedSpansError("spans labelled PROTECTED have no attribute type")
        return {a: by_role.get(r, "keep") for a, r in self.roles.items()}


COLUMN_POLICY = AttributePolicy({"name": "direct", "record_no": "direct", "address": "direct", "account_no": "direct", "birth_date": "indirect", "age": "indirect", "gender": "indirect", "zipcode": "indirect", "nation": "indirect", "region": "indirect", "diagnosis": "sensitive", "balance": "sensitive"})
LABEL_POLICY = AttributePolicy({"Name": "direct", "RecordNo": "direct", "Address": "direct", "AccountNo": "direct", "BirthDate": "indirect", "Age": "indirect", "Gender": "indirect", "Zipcode": "indirect", "Diagnosis": "sensitive"})


def full_deid(view: DataFrame, policy: AttributePolicy = COLUMN_POLICY) -> DataFrame:
    """Drop every direct and indirect identifier."""
    return view.drop("person_id", *policy.of("direct", "indirect"))


def partial_deid(view: DataFrame, policy: AttributePolicy = COLUMN_POLICY) -> DataFrame:
    """Drop direct identifiers only."""
    return view.drop("person_id", *policy.of("direct"))
