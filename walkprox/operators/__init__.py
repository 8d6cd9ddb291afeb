"""Graph, transition, measure, sampling, application and metric operators."""
