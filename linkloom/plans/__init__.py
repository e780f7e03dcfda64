"""Stage pipeline, measures and the experiment workloads."""
