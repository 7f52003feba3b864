"""Which site holds which columns."""

from __future__ import annotations

from .lists import AttributeSpec


def assign_attributes(attributes: list[AttributeSpec], workers: int, strategy: str = "round_robin", sizes: dict[str, int] | None = None) -> dict[str, list[AttributeSpec]]:
    """Each attribute at one site: in turn, the largest list to the least loaded site (lpt), or where its data are (pinned)."""
    out: dict[str, list[AttributeSpec]] = {}
    if strategy == "pinned":
        for a in attributes:
            out.setdefault(a.site, []).append(a)
        return out
    names = [f"site{i}" for i in range(workers)]
    out = {n: [] for n in names}
    if strategy == "round_robin":
        for i, a in enumerate(attributes):
            out[names[i % workers]].append(a)
    elif strategy == "lpt":
        load = dict.fromkeys(names, 0)
        for a in sorted(attributes, key=lambda a: -(sizes or {}).get(a.name, 1)):
            site = min(names, key=lambda n: (load[n], n))
            out[site].append(a)
            load[site] += (sizes or {}).get(a.name, 1)
    else:
        raise ValueError(strategy)
    return {k: v for k, v in out.items() if v}
