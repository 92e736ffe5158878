"""Algebra of edge functions: piece-wise linear times, piece-wise constant tolls."""
