"""The method's experiments and the operators around them as named queries."""
