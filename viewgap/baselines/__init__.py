"""Fourteen baselines and cheap controls behind one interface.

The networks follow their publications in reduced size, in numpy; what is
reduced is said in each docstring. All share inputs, thresholds and measures
with the view-gap detector.
"""
