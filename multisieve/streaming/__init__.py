"""Stream matching across packet borders and windowed alerts."""
