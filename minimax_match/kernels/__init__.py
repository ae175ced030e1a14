"""Kernels for one group or component that fits a task: numpy and plain Python, called through Arrow."""
