"""Streaming maintenance of sketch states."""
