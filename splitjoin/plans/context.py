"""What a join runs on: sites, memory, page and packet sizes."""

from __future__ import annotations

from dataclasses import dataclass, replace
from fractions import Fraction


@dataclass(frozen=True)
class JoinContext:
    """``disks`` hold the inputs; ``join_sites`` join. ``memory`` is the joining memory over the size of the inner.

    ``config``: ``local`` joins on the disk sites, ``remote`` on as many others, ``mixed`` on both.
    ``slack`` widens a site's capacity, for inputs so small that chance alone overfills a site.
    """

    disks: int = 8
    join_sites: int = 8
    config: str = "local"
    memory: Fraction = Fraction(1)
    page_bytes: int = 8192
    row_bytes: int = 208
    packet_bytes: int = 2048
    entry_bytes: int = 40
    slack: Fraction = Fraction(1)
    hash: str = "mix"
    seed: int = 7
    schedule: str = "single_plan"
    max_passes: int = 32
    #: Where a site's spill lies: ``site`` on one disk, ``spread`` over all, or where the file system puts it.
    spill_mode: str | None = None
    #: The largest side that may be broadcast.
    broadcast_bytes: int = 64 << 20

    def __post_init__(self):
        if self.config not in ("local", "remote", "mixed"):
            raise ValueError(f"no configuration named {self.config!r}")
        if self.schedule not in ("single_plan", "serial"):
            raise ValueError(f"no schedule named {self.schedule!r}")
        if self.spill_mode not in (None, "site", "spread"):
            raise ValueError(f"no place for spills named {self.spill_mode!r}")
        if self.disks < 1 or self.join_sites < 1 or self.memory <= 0:
            raise ValueError("sites and memory must be positive")

    def but(self, **changes) -> JoinContext:
        return replace(self, **changes)

    @property
    def first_join_site(self) -> int:
        """Number of the first joining site; disk sites are numbered from 0."""
        return self.disks if self.config == "remote" else 0
