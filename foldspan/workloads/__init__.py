"""The workloads: name -> query, and SQL that gives the same rows where SQL can."""
