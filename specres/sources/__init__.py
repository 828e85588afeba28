"""Where rows and frames come from and go to."""

from specres.sources.frames import read_frames, write_frames
from specres.sources.tables import load, stage

__all__ = ["load", "read_frames", "stage", "write_frames"]
