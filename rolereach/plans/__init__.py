"""Planning of update batches, cost measures, SQL forms and workloads."""
