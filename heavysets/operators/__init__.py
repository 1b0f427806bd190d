"""Steps of the methods as DataFrame-to-DataFrame functions."""
