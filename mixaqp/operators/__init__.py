"""Sampling, frequency tables, encoders and relational operators."""
