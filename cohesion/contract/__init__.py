"""Queries by key with the SQL each is compared with."""

from __future__ import annotations

from cohesion.contract.case import Case


def all_cases() -> dict[str, Case]:
    from cohesion.contract import graph_cases, ops_cases

    return graph_cases.CASES | ops_cases.CASES
