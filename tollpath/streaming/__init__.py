"""Live observations to edge functions."""
