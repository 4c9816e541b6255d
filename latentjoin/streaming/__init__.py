"""Structured Streaming: cleaned event streams, windowed strengths and folding in."""
