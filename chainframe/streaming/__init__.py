"""Streams: windowed statistics, cleaning, a stateful filter and a chain over micro-batches."""
