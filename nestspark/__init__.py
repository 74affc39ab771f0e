"""Containment joins over nested sets, and training-data operators, as DataFrame plans."""
