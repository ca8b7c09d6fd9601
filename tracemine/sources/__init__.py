"""Inputs and outputs: adapters, readers, sinks, fault injection and simulation."""
