"""Candidates, scores, calibration, significance and detection."""
