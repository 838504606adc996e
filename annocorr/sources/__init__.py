"""Readers, sinks and the derived relations the experiments run on."""
