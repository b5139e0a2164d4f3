"""Hardware, cost and simulation parameters with their base values."""

from __future__ import annotations

from dataclasses import dataclass, replace
from enum import Enum


@dataclass(frozen=True)
class Topology:
    """A tree of hosts, I/O buses and disks; disks are numbered from 0 through the whole system."""

    hosts: int = 4
    buses_per_host: int = 4
    disks_per_bus: int = 2

    @property
    def disks_per_host(self) -> int:
        return self.buses_per_host * self.disks_per_bus

    @property
    def buses(self) -> int:
        return self.hosts * self.buses_per_host

    @property
    def disks(self) -> int:
        return self.hosts * self.disks_per_host


class Layout(str, Enum):
    """How many documents one independent index covers."""

    PER_DISK = "per_disk"
    PER_BUS = "per_bus"
    PER_HOST = "per_host"
    GLOBAL = "global"

    def span(self, topo: Topology) -> int:
        """Disks that hold one index."""
        return {"per_disk": 1, "per_bus": topo.disks_per_bus, "per_host": topo.disks_per_host, "global": topo.disks}[self.value]

    def shards(self, topo: Topology) -> int:
        return topo.disks // self.span(topo)

    def stripe_span(self, topo: Topology) -> int:
        """Disks that a striped list uses: those of the shard, and in the global layout those of the owning host."""
        return topo.disks_per_host if self is Layout.GLOBAL else self.span(topo)


class Exec(str, Enum):
    """How an AND query runs."""

    LOCAL_AND = "local_and"
    SPLIT_AND = "split_and"
    RAREST_FIRST = "rarest_first"
    WIDEST_FIRST = "widest_first"
    WIDEST_RAREST = "widest_rarest"
    ADAPTIVE = "adaptive"


@dataclass(frozen=True)
class CorpusParams:
    """The synthetic corpus: documents, words per document, vocabulary, and queries over its top share."""

    documents: int = 667_260
    words: int = 12_000
    vocabulary: int = 1_815_322
    keywords: int = 5
    query_vocab_frac: float = 0.01

    @property
    def query_words(self) -> int:
        n = int(self.query_vocab_frac * self.vocabulary + 1e-9)
        if n < 1:
            raise ValueError("the share of query words leaves no word")
        return n


@dataclass(frozen=True)
class CostParams:
    """Device speeds, instruction counts and message sizes; times in ms, speeds in Mbit/s, sizes in bytes."""

    # Fixed values of the base case.
    disk_mbits: float = 10.4
    disk_buffer: int = 32_768
    block_size: int = 512
    seek_ms: float = 6.0
    buffer_ms: float = 4.0
    bus_ms: float = 0.0
    bus_mbits: float = 24.0
    lan_ms: float = 0.1
    lan_mbits: float = 10.0
    cpu_speed: float = 1.0
    multiprogram: int = 4
    query_instr: int = 50_000
    subquery_instr: int = 10_000
    subquery_bytes: int = 1024
    fetch_instr: int = 5_000
    merge_instr: int = 10
    union_instr: int = 1
    decompress_instr: int = 10
    answer_bytes: int = 4
    entry_bits: int = 10
    compress: float = 0.5
    stripe_frac: float = 0.0
    max_time_s: float = 100_000.0
    rel_ci: float = 0.05
    level: float = 0.90
    batch: int = 100
    # Our own: a rate for the relative CPU speed, and readings and options of the model.
    instr_per_ms: float = 50_000.0
    split_decompress: bool = False  # decompression charged apart from merging
    overlap: bool = True  # the bus is asked for while the disk still loads
    whole_buffers: bool = True  # buffer loads are counted in whole buffers
    broadcast: bool = False  # a phase-1 result crosses the LAN once for all hosts
    pipeline: bool = False  # a subquery's CPU work overlaps its fetches
    early_stop_frac: float = 1.0  # share of each list that is read
    doc_fetch_bytes: int = 0  # bytes read per answer document
    open_rate: float = 0.0  # queries a second that arrive from outside; 0 is the closed system

    def with_(self, **changes) -> "CostParams":
        return replace(self, **changes)

    def transmit(self, mbits: float, size: float) -> float:
        """ms for so many bytes."""
        return size * 8 / (mbits * 1000)

    def cpu(self, instr: float) -> float:
        """ms for so many instructions."""
        return instr / (self.instr_per_ms * self.cpu_speed)
