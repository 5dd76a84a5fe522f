"""Windowed and stateful streams, and micro-batches sorted with reused splitters."""
