"""Run generators, run storage, merging and measures."""
