"""Models, measures, identification, evaluation and the experiment workloads."""
