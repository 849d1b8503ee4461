"""Kernels that run inside a task."""
