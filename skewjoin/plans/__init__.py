"""Cost measures, profiles, the advisor and phase metrics."""
