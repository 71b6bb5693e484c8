"""One run's technique choices, each switchable alone, and the named presets."""

from __future__ import annotations

from dataclasses import dataclass, replace

LAYOUTS = ("edge_array", "adjacency", "grid")
BUILDERS = ("none", "dynamic", "count_sort", "radix")
FLOWS = ("push", "pull", "push_pull")
SYNCS = ("shared", "owned")
PLACEMENTS = ("unplaced", "interleaved", "placed")


class ConfigError(ValueError):
    """A combination of techniques that cannot exist."""


@dataclass(frozen=True)
class Config:
    """``shared`` sends messages over a shuffle to their reducer; ``owned`` keeps edges with the vertex they write to.

    ``ranges`` is the side of a grid, ``list_ranges`` the number of directories that lists are kept in (raise it with
    the graph: a step reads the directories of its active vertices), ``alpha`` and ``mode`` steer push-pull.
    """

    layout: str = "adjacency"
    builder: str = "radix"
    flow: str = "push"
    sync: str = "shared"
    placement: str = "unplaced"
    undirected: bool = False
    sorted_lists: bool = False
    early_stop: bool = False
    local_first: bool = True
    ranges: int = 256
    list_ranges: int = 16
    nodes: int = 4
    alpha: int = 20
    mode: str = "auto"
    chunk: int = 65_536

    def validate(self) -> Config:
        for value, allowed in ((self.layout, LAYOUTS), (self.builder, BUILDERS), (self.flow, FLOWS), (self.sync, SYNCS), (self.placement, PLACEMENTS)):
            if value not in allowed:
                raise ConfigError(f"{value!r} is none of {allowed}")
        if self.layout == "edge_array" and self.sync == "owned":
            raise ConfigError("an edge array has no owner for a written vertex: sort it into lists or a grid first")
        if self.layout == "edge_array" and self.builder != "none":
            raise ConfigError("an edge array is used as it is; its builder is 'none'")
        if self.layout != "edge_array" and self.builder == "none":
            raise ConfigError(f"a {self.layout} needs a builder")
        if self.layout == "grid" and self.builder == "count_sort":
            raise ConfigError("a grid is built by 'radix' or 'dynamic'")
        if self.layout == "adjacency" and self.flow == "push" and self.sync == "owned":
            raise ConfigError("pushing along lists writes to vertices of others: only pull is owned there")
        if self.flow == "push_pull" and self.layout != "adjacency":
            raise ConfigError("push_pull switches between out- and in-lists: it needs an adjacency")
        if self.early_stop and (self.layout, self.flow) not in (("adjacency", "pull"), ("adjacency", "push_pull")):
            raise ConfigError("only pulling from lists can stop early")
        if self.mode not in ("auto", "push", "pull"):
            raise ConfigError(f"{self.mode!r} is none of auto, push, pull")
        if min(self.ranges, self.list_ranges, self.nodes, self.alpha, self.chunk) < 1:
            raise ConfigError("ranges, list_ranges, nodes, alpha and chunk are at least 1")
        return self


PRESETS: dict[str, Config] = {
    "edge_array": Config("edge_array", "none"),
    "list_push": Config(),
    "list_pull": Config(flow="pull", sync="owned", sorted_lists=True, early_stop=True),
    "grid_push_shared": Config("grid", flow="push"),
    "grid_push_owned": Config("grid", flow="push", sync="owned"),
    "grid_pull_owned": Config("grid", flow="pull", sync="owned"),
    "vertex_switching": Config(flow="push_pull", early_stop=True, sorted_lists=True),
    "vertex_switching_placed_a": Config(flow="push_pull", early_stop=True, sorted_lists=True, placement="placed", nodes=2),
    "vertex_switching_placed_b": Config(flow="push_pull", early_stop=True, sorted_lists=True, placement="placed", nodes=4),
    "edge_streaming": Config("edge_array", "none"),
    "cell_streaming": Config("grid", flow="push", sync="owned"),
}


def preset(name: str, **changes) -> Config:
    return replace(PRESETS[name], **changes).validate()
