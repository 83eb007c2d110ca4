"""A small statement language: several clustering tasks in one script.

    GROUP points INTO 4 BY g0, g1 AS coarse SEED 3 STOP AFTER 5;
    GROUP points INTO 9 BY g0, g1 STOP BELOW 0.01 METRIC manhattan;
"""

from __future__ import annotations

import re

from .tasks import ClusterTask, StopRule, TaskGroup

_TASK = re.compile(
    r"GROUP\s+(?P<table>\w+)\s+INTO\s+(?P<k>\d+)\s+BY\s+(?P<attributes>\w+(?:\s*,\s*\w+)*)"
    r"(?:\s+AS\s+(?P<name>\w+))?(?:\s+SEED\s+(?P<seed>\d+))?"
    r"(?:\s+STOP\s+AFTER\s+(?P<after>\d+))?(?:\s+STOP\s+BELOW\s+(?P<below>[\d.eE+-]+))?(?:\s+METRIC\s+(?P<metric>\w+))?",
    re.IGNORECASE,
)


def parse(text: str) -> tuple[str, TaskGroup]:
    """(table, group) of a script whose statements are all over one table."""
    tasks, tables = [], set()
    for number, part in enumerate(p.strip() for p in text.split(";") if p.strip()):
        m = _TASK.fullmatch(part)
        if not m:
            raise ValueError(f"not a clustering statement: {part}")
        tables.add(m["table"])
        stop = StopRule(int(m["after"] or 10), float(m["below"]) if m["below"] else None)
        attributes = tuple(a.strip() for a in m["attributes"].split(","))
        tasks.append(ClusterTask(m["name"] or f"task{number}", int(m["k"]), attributes, int(m["seed"] or 0), stop, (m["metric"] or "euclidean").lower()))
    if len(tables) != 1:
        raise ValueError("the statements of a script cluster one table")
    return tables.pop(), TaskGroup(tasks)
