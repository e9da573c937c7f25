"""What each form of index can answer."""

from __future__ import annotations

from typing import NamedTuple


class Form(NamedTuple):
    form: str
    conjunction: bool
    ranking: bool
    sequence: bool
    proximity: bool
    exact: bool  # without a look at the text
    holds: str


FORMS = (
    Form("record entries", True, False, False, False, True, "gaps"),
    Form("entries with frequencies", True, True, False, False, True, "gaps, counts"),
    Form("entries with positions", True, True, True, True, True, "gaps, counts, positions"),
    Form("word-level entries", True, True, True, True, True, "places"),
    Form("word slices", True, False, False, False, False, "bits"),
    Form("pair slices", True, False, True, False, False, "bits"),
    Form("full scan", True, True, True, True, False, "none"),
)


def able(**needs: bool) -> list[str]:
    """Forms that have all that is needed, such as ``ranking=True``."""
    return [f.form for f in FORMS if all(getattr(f, k) >= v for k, v in needs.items())]
