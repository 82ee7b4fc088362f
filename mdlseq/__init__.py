"""mdlseq: description-length mining of event groups in time-ordered streams, on Spark DataFrames."""
