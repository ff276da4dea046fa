"""The two damaged views: by windowed dispersion in time, by amplitude in the spectrum."""
