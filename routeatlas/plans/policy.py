"""Routing policy switches and their presets."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Policy:
    """What the route search obeys. Defaults are the full predictor's.

    export: 'none', 'valley_free' (up and down layers) or 'triples' (observed runs of three ASes).
    prefer: 'none', 'relationship' (customer, peer, provider) or 'observed' (stored preferences at equal length).
    planes: answer from the source's own links first. directed: use links only as observed (else both ways).
    providers: 'none', 'as', 'prefix' (falls back to the AS). exit: 'early' (hot potato: distance to the AS's exit before
    anything else) or 'none' (whole latency alone). from_src_scope: 'own' (a source's plane holds its own traces) or 'all' (one
    plane of all sources' traces). label_key: 'node' or 'node_next_as' (a node keeps
    one label for each next AS, so a check further back can't be masked by the best one).
    """

    late_exit: bool = True
    export: str = "triples"
    triple_min_degree: int = 5
    prefer: str = "observed"
    planes: bool = True
    exit: str = "early"
    from_src_scope: str = "own"
    directed: bool = True
    providers: str = "prefix"
    label_key: str = "node"
    siblings: str = "both"
    unknown: str = "drop"
    forbid_as_repeat: bool = True
    max_hops: int = 24
    solver: str = "auto"

    @property
    def layered(self) -> bool:
        return self.export == "valley_free"


BASE = Policy(export="valley_free", prefer="relationship", planes=False, directed=False, providers="none")
PRESETS: dict[str, Policy] = {"base": BASE}
PRESETS["asym"] = replace(BASE, planes=True, directed=True)
PRESETS["triples"] = replace(PRESETS["asym"], export="triples")
PRESETS["prefs"] = replace(PRESETS["triples"], prefer="observed")
PRESETS["full"] = replace(PRESETS["prefs"], providers="prefix")
#: Latency weights alone, as a plain shortest path.
PLAIN = Policy(late_exit=False, export="none", prefer="none", planes=False, directed=True, providers="none", forbid_as_repeat=False)
