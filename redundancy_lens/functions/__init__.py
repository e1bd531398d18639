"""Measures as DataFrame plans."""
