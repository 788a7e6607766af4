"""Hybrid similarity joins over geolocated series, as DataFrame plans."""
