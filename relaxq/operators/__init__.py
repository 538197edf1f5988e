"""Reusable operators: skyline kernels, boxes, range and as-of joins."""
