"""Automata, grammars, kernels and the operators around them."""
