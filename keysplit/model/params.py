"""Constants and settings of the cost model."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class CostParams:
    """Fixed values of the model's machine: milliseconds, and bytes of a row."""

    t_page: float = 17.0
    t_put: float = 0.5
    t_hash: float = 0.25
    t_cmp: float = 0.25
    t_move: float = 0.1
    row_bytes: float = 100.0
    t_rotation: float = 0.0  # added for each track of a page beyond the first
    track_bytes: float = 0.0  # 0: page time doesn't depend on the page's size

    def scaled_cpu(self, factor: float) -> CostParams:
        return replace(self, t_put=self.t_put * factor, t_hash=self.t_hash * factor, t_cmp=self.t_cmp * factor, t_move=self.t_move * factor)

    def page_time(self, page: float) -> float:
        """Constant up to a track; each more track that a page touches adds a rotation."""
        if not self.track_bytes:
            return self.t_page
        return self.t_page + self.t_rotation * max(0, -(-page // self.track_bytes) - 1)


@dataclass(frozen=True)
class Workspace:
    """Buffers of a page each; one more serves the far side. Double buffering halves what is usable."""

    page: float
    bufs: int
    filter_bits: int = 1 << 16
    double_buffer: bool = False

    @property
    def usable(self) -> int:
        return max(1, self.bufs // 2) if self.double_buffer else self.bufs

    @property
    def bytes(self) -> float:
        return self.usable * self.page


def split_memory(total: float, page: float, share: float) -> Workspace:
    """A workspace that gives this share of the memory to filters."""
    return Workspace(page, max(2, int(total * (1 - share) // page)), max(1, int(total * share * 8)))
