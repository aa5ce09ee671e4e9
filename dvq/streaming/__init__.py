"""Continual maintenance of synopses from event feeds."""
