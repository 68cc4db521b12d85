"""Inputs: table loaders, nested collections built from tables, samplers and a reader of file heads."""
