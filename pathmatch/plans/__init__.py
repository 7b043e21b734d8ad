"""Pair indexes, schedules, sessions, baselines, workloads and their SQL twins."""
