"""Every switch of a policy is read somewhere."""

import re
from dataclasses import fields
from pathlib import Path

import routeatlas
from routeatlas.plans.policy import Policy


def test_no_switch_without_effect():
    code = "".join(p.read_text() for p in Path(routeatlas.__file__).parent.rglob("*.py"))
    assert [f.name for f in fields(Policy) if not re.search(rf"\b(p|policy|self)\.{f.name}\b", code)] == []
