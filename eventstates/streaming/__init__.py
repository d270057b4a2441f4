"""Ticks and states of an event stream."""
