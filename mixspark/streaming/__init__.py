"""Stream scoring, stepwise fitting and windowed features."""
