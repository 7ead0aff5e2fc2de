"""Structured Streaming over detections that arrive as events."""
