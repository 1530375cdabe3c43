"""Cost models, accuracy measures, tiers and experiment workloads."""
