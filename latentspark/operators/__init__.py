"""Samplers, synchronisation, placement, schedules, snapshots and measures."""
