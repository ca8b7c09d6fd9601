"""The methods, one module for each step of the diagnosis."""
